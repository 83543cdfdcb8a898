"""Connected components of a link table by alternating large-star and small-star steps.

Every step is a window over the neighbours of a vertex and stays on the cluster; the
number of rounds grows with the logarithm of the longest path.  A vertex with very
many neighbours is a long window partition but never a row: windows stream.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairsieve.llm.common import discard, materialise


def _least(edges: DataFrame) -> DataFrame:
    """u -> least of u and its neighbours; pre-aggregated before the shuffle, so hubs are cheap."""
    return edges.groupBy("u").agg(F.min("v").alias("m"))


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """vertex, label (least vertex reachable) of every vertex that has a link to another one."""
    edges = links.select(F.col(a).cast("long").alias("u"), F.col(b).cast("long").alias("v")).filter("u <> v")
    edges = materialise(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "edges")
    seen = None
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = _least(both).select("u", F.least("u", "m").alias("m"))
        large = both.filter("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        low2 = _least(large)
        small = large.join(low2, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v")
        small = small.unionByName(low2.select("u", F.col("m").alias("v"))).distinct()
        new = materialise(small, "edges")
        state = new.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        discard(edges)
        edges = new
        if seen == state:
            break
        seen = state
    star = edges.select(F.col("u").alias("vertex"), F.col("v").alias("label"))
    return star.unionByName(edges.select(F.col("v").alias("vertex"), F.col("v").alias("label")).distinct())
