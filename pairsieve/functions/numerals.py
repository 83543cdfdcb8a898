"""Matching ratio of digit sequences: decided by exact rules where possible, else by the standard matcher in Arrow batches."""

from __future__ import annotations

from collections.abc import Iterator
from difflib import SequenceMatcher

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from pairsieve.functions.native import multiset_bound


def matching_ratio(x: str, y: str, autojunk: bool = True) -> float:
    """2 x matched symbols / all symbols; 1 for two empty sequences.  The order of the arguments matters."""
    return 1.0 if not x and not y else SequenceMatcher(None, x, y, autojunk).ratio()


@F.pandas_udf(DoubleType())
def _ratio(pairs: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
    for xs, ys in pairs:
        yield pd.Series([None if x is None or y is None else matching_ratio(x, y) for x, y in zip(xs, ys, strict=True)], dtype="float64")


def numeral_similarity(df: DataFrame, x: str = "digits_src", y: str = "digits_tgt", out: str = "numeral_sim", at_least: float = 0.0) -> DataFrame:
    """``df`` with the ratio of ``x`` and ``y``.

    Equal sequences give 1, an empty one 0, a null null; only the others reach Python, as
    nulls stand in for the decided ones.  With ``at_least`` pairs whose exact upper bound is
    below it keep the bound as their value: they fail the cut-off either way.
    """
    a, b = F.col(x), F.col(y)
    bound = multiset_bound(a, b)
    decided: Column = F.when(a.isNull() | b.isNull(), F.lit(None)).when(a == b, 1.0).when((a == "") | (b == ""), 0.0).when(bound < at_least, bound)
    open_ = a.isNotNull() & b.isNotNull() & decided.isNull()
    asked = df.withColumns({"__x": F.when(open_, a), "__y": F.when(open_, b)})
    return asked.withColumn(out, F.coalesce(decided, _ratio("__x", "__y"))).drop("__x", "__y")
