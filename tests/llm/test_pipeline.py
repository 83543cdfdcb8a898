"""The stages of the pipeline on null and repeated ids, repeated rows and clashing columns, against what each must keep."""

import glob
import random

import corpus_pipeline as P
import pytest
from pyspark.sql import functions as F

from pairsieve.llm import common as C

WORDS = [f"{a}{b}{c}" for a in "bdfgk" for b in "aeiou" for c in "lmnrst"]


def text(n, seed):
    r = random.Random(seed)
    return " ".join(r.choice(WORDS) for _ in range(n))


@pytest.mark.parametrize("files", [False, True])
def test_stages_decide_by_row(spark, tmp_path, files):
    again = (lambda d: C.materialise(d.repartition(3), "docs")) if files else (lambda d: d)
    passage = text(40, 900)
    good = [text(90, i) for i in range(4)]
    near = good[1].split()
    near[10] = "other"
    rows = [
        (1, good[0]), (None, good[1]), (None, "too short"), (3, good[2]), (3, good[2]), (None, " ".join(near)), (None, None),
        (1, text(40, 50) + " " + passage + " " + text(40, 51)), (None, good[3]), (9, ""),
    ]
    schema = "doc_id long, text string, lang string, source string, n_chars long, kept string, n_words string, component_id string, label string, row string"
    docs = again(spark.createDataFrame([(i, t, "en", "s", None if t is None else len(t), "k", "w", "c", "l", "r") for i, t in rows], schema))
    spark.createDataFrame([(5, passage), (6, None)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    texts = lambda d: sorted(r["text"] for r in d.collect())

    kept = P.quality_rules(spark, docs, str(tmp_path))
    assert kept.columns == docs.columns and texts(kept) == sorted(t for _, t in rows if t and t not in ("too short", ""))
    one = P.near_duplicates(spark, again(kept), str(tmp_path))
    left = texts(one)
    assert one.columns == docs.columns and len(left) == 5 and set(good[:1] + good[2:]) < set(left) and sum(t in (good[1], " ".join(near)) for t in left) == 1
    clean = P.decontamination(spark, again(one), str(tmp_path))
    assert clean.columns == docs.columns and texts(clean) == sorted(t for t in left if passage not in t)
    private = P.personal_data(spark, again(clean), str(tmp_path))
    assert private.columns == docs.columns and texts(private) == texts(clean)
    pieces = P.sequence_packing(spark, private, str(tmp_path)).collect()
    assert len(pieces) == 4 and sum(p["length"] for p in pieces) <= 2048 and len({p["sequence_id"] for p in pieces}) == 1
    assert P.sequence_packing(spark, P.quality_rules(spark, docs.limit(0), str(tmp_path)), str(tmp_path)).count() == 0


def test_row_keys_come_from_the_files_and_stay(spark):
    docs = C.materialise(spark.range(1000).select((F.col("id") % 7).alias("doc_id"), F.col("id").alias("x")).repartition(5), "docs")
    rows = C.with_rows(docs)
    assert rows.columns == ["doc_id", "x", C.ROW] and not hasattr(rows, "_pairsieve_path")
    one = {r["x"]: r[C.ROW] for r in rows.collect()}
    assert len(set(one.values())) == 1000
    assert one == {r["x"]: r[C.ROW] for r in rows.select("x", C.ROW).repartition(3).collect()}
    assert len({r[C.ROW] for r in C.with_rows(docs.withColumn("e", F.explode(F.array(F.lit(1), F.lit(2))))).collect()}) == 2000
    assert C.with_rows(docs.limit(0)).count() == 0
    none = C.materialise(docs.limit(0), "none")
    assert C.with_rows(none).count() == 0


def test_settle_leaves_one_table(spark):
    made = []

    def make():
        made.append(C.materialise(spark.range(3), "a"))
        made.append(C.settle(lambda: C.materialise(spark.range(5), "b").filter("id > 1"), "c"))
        return made[0].union(made[1])

    out = C.settle(make, "out")
    assert sorted(r[0] for r in out.collect()) == [0, 1, 2, 2, 3, 4]
    there = lambda d: bool(glob.glob(d._pairsieve_path.removeprefix("file:") + "/*"))
    assert there(out) and not any(there(d) for d in made)
    with pytest.raises(ZeroDivisionError):
        C.settle(lambda: made.append(C.materialise(spark.range(3), "d")) or 1 / 0)
    assert not there(made[-1])


def test_driver_gives_memory_back(spark):
    C._relieved[0] = -1e9
    C.materialise(spark.range(3), "few")
    assert C._relieved[0] > -1e9 and "Trim native heap" in C.relieve(spark)
