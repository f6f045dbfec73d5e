"""Neighbourhoods of many walks: every tuple once, at its first hop, with no pair of a walk and a tuple on disk."""

import os

import numpy as np
import pytest
from pyspark.sql import functions as F

from rulesieve.operators import sampling as S
from rulesieve.sources.catalog import TID


def _steps(rows, starts, hops):
    """{(round, walk, tid): step} by plain search; ``rows``: tid -> values."""
    out = {}
    for walk in {s[:2] for s in starts}:
        front = {s[2] for s in starts if s[:2] == walk}
        out |= {(*walk, t): 0 for t in front}
        for hop in range(1, hops + 1):
            values = {(i, v) for t in front for i, v in enumerate(rows[t]) if v is not None}
            front = {t for t, own in rows.items() if (*walk, t) not in out and any((i, v) in values for i, v in enumerate(own))}
            out |= {(*walk, t): hop for t in front}
    return out


@pytest.mark.parametrize("hops", [0, 1, 2, 3, 5])
@pytest.mark.parametrize("text", [False, True])
def test_reach_equals_plain_search(spark, monkeypatch, hops, text):
    for name, small in (("BLOCK_WALKS", 5), ("BLOCK_ENTRIES", 90), ("BATCH_TUPLES", 40)):
        monkeypatch.setattr(S, name, small)
    name = (lambda i: f"t{i}") if text else int
    rng = np.random.default_rng(hops)
    rows = {name(i): [None if rng.random() < 0.2 else f"v{rng.integers(0, n)}" for n in (60, 90, 70)] for i in range(120)}
    rows[name(120)] = ["alone", None, "only"]
    starts = [(k % 2, k / 4, name(t)) for k in range(24) for t in rng.choice(121, 1 + k % 3, replace=False).tolist()] + [(0, 99.5, name(120))]
    kind = "string" if text else "int"
    df = spark.createDataFrame([(t, *v) for t, v in rows.items()], f"{TID} {kind}, a string, b string, c string")
    lists = S.position_lists(df, ["a", "b", "c"])
    start = spark.createDataFrame([*starts, *starts[:4]], f"round int, walk double, tid {kind}")  # repeated starts count once
    got = S.reach(start, lists, hops)
    assert got.dtypes == S.neighbourhood(start, lists, hops).dtypes
    got = [tuple(r) for r in got.select("round", "walk", "tid", "step").collect()]
    assert len(got) == len({x[:3] for x in got})
    assert {x[:3]: x[3] for x in got} == _steps(rows, set(starts), hops)


def test_no_value_is_shared(spark):
    df = spark.range(20).selectExpr(f"id AS {TID}", "id AS a")
    start = df.select(F.lit(0).alias("round"), F.col(TID).alias("walk"), F.col(TID).alias("tid"))
    assert S.reach(start, S.position_lists(df, ["a"]), 2).filter("step = 0 AND walk = tid").count() == 20
    assert S.reach(start.limit(0), S.position_lists(df, ["a"]), 2).isEmpty()


def test_two_hops_keep_no_pairs_on_disk(spark, tmp_path):
    """Nearly all documents have one beginning, so the 240 walks or so reach all of them: 900,000 pairs."""
    from rulesieve.plans import experiments

    text = F.concat(F.when(F.col("id") % 50 == 0, F.col("id").cast("string")).otherwise(""), F.lit("x" * 45))
    docs = spark.range(4000).select(F.col("id").alias("doc_id"), text.alias("text"), F.lit("en").alias("lang"), F.lit("s").alias("source"), (F.col("id") % 700).alias("n_chars"))
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    docs.select("doc_id", F.lit(0.5).alias("quality"), F.lit(0).alias("toxic")).write.parquet(str(tmp_path / "labels.parquet"))
    top = spark.sparkContext.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir")
    size = lambda: sum(os.path.getsize(f"{d}/{f}") for d, _, fs in os.walk(top.removeprefix("file:")) for f in fs)
    before = size()
    got = experiments.bfs_two_hops(spark, str(tmp_path))
    walks = docs.filter(F.substring(F.md5(F.concat(F.lit("hop|"), F.col("doc_id").cast("string"))), 1, 1) == "0").count()
    assert got.distinct().count() == got.count() > 0.9 * 4000 * walks
    assert size() - before < 5e6
