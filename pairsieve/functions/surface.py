"""The features as SQL functions, a table function and an ML transformer."""

from __future__ import annotations

from pyspark import keyword_only
from pyspark.ml import Transformer
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.param.shared import Param, Params, TypeConverters
from pyspark.ml.util import DefaultParamsReadable, DefaultParamsWritable
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from pairsieve.functions import native as N
from pairsieve.spec import PAIRS, PairSpec

#: SQL bodies; Catalyst inlines them, so they cost what the expressions cost.
_TOKENS = "filter(split({0}, ' +'), w -> w <> '')"


def register(spark: SparkSession, spec: PairSpec) -> None:
    """char_score_english, char_score_foreign, term_punct, len_ratio, has_markup, corpus_ok, token_grams of the session."""
    quote = lambda x: x.replace("\\", "\\\\")

    def put(name: str, args: str, kind: str, body: str) -> None:
        spark.sql(f"create or replace temporary function {name}({args}) returns {kind} return {body}")

    for name, ranges in (("english", spec.english), ("foreign", spec.foreign)):
        seen = quote(r"regexp_replace(t, '[\s\p{P}]', '')")
        put(f"char_score_{name}", "t string", "double", f"if(length({seen}) = 0, 0D, length(regexp_replace({seen}, '[^{quote(ranges)}]', '')) / length({seen}))")
    marks = lambda c: f"regexp_count({c}, '{quote(N.TERMINAL)}')"
    put("term_punct", "a string, b string", "double", f"0D - ln(abs({marks('a')} - {marks('b')}) + greatest({marks('a')} - 1, 0) + greatest({marks('b')} - 1, 0) + 1D)")
    put("len_ratio", "a string, b string", "double", "if(greatest(length(a), length(b)) = 0, 0D, least(length(a), length(b)) / greatest(length(a), length(b)))")
    put("has_markup", "t string", "boolean", f"t rlike '{quote(N.MARKUP)}'")
    x, y = (f"size({_TOKENS.format(c)})" for c in "ab")
    put("corpus_ok", "a string, b string", "int", f"cast({x} between 1 and 100 and {y} between 1 and 100 and greatest({x}, {y}) <= 9 * least({x}, {y}) and not has_markup(a) and not has_markup(b) as int)")
    spark.udtf.register("token_grams", TokenGrams)


@udtf(returnType="g: string")
class TokenGrams:
    """The n-grams of a text's words, a row each."""

    def eval(self, text: str, n: int):
        ws = [w for w in (text or "").split(" ") if w]
        for i in range(len(ws) - n + 1):
            yield (" ".join(ws[i : i + n]),)


class PairFeatures(Transformer, DefaultParamsReadable, DefaultParamsWritable):
    """Native features of src and tgt, and the vector ``features`` of them."""

    pair = Param(Params._dummy(), "pair", "name of the language pair", typeConverter=TypeConverters.toString)
    COLUMNS = ["char_en", "char_fg", "term_punct", "corpus_ok", "len_ratio"]

    @keyword_only
    def __init__(self, *, pair: str = "A"):
        super().__init__()
        self._setDefault(pair="A")
        self._set(**self._input_kwargs)

    def _transform(self, dataset: DataFrame) -> DataFrame:
        return VectorAssembler(inputCols=self.COLUMNS, outputCol="features").transform(N.native_features(dataset, PAIRS[self.getOrDefault(self.pair)]))
