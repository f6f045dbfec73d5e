import math

import pytest
from pyspark.sql import functions as F

from rulesieve.operators import sampling as S
from rulesieve.sources.catalog import TID, Catalog


@pytest.fixture(scope="module")
def df(spark):
    rows = [(i, i // 4, i % 7) for i in range(200)]
    return Catalog(spark).add("r", spark.createDataFrame(rows, "id int, g int, h int"), ["id"])["r"]


def test_planner_example():
    p = S.plan_rounds(0.1, 0.9, 100, 0.1, 0.2, 0.9)
    assert (p.k, p.sigma, p.capped) == (6, 2, False) and math.isclose(p.delta, 0.8560975609756097)
    assert S.plan_rounds(0.1, 0.6, 100).capped and S.plan_rounds(0.1, 0.6, 100, max_rounds=10**6).k == 30873
    assert S.plan_rounds(0.1, 0.8, 100, max_rounds=100).k == 22 and S.plan_rounds(0.1, 0.95, 100).k == 3


def test_position_lists(df):
    got = S.position_lists(df, ["g"]).groupBy("value").agg(F.max("pos").alias("m"), F.first("size").alias("s")).collect()
    assert len(got) == 50 and all(r.m == r.s == 4 for r in got)


@pytest.mark.parametrize("choice", ["edge", "uniform"])
def test_walk_size_and_repeatability(df, choice):
    a = S.walk_sample(df, ["g"], 0.2, length=4, seed=3, rounds=2, choice=choice)
    rows = sorted(map(tuple, a.collect()))
    for r in (0, 1):
        assert 40 <= len([x for x in rows if x[0] == r]) <= 45
    assert rows == sorted(map(tuple, S.walk_sample(df, ["g"], 0.2, length=4, seed=3, rounds=2, choice=choice).collect()))
    assert len(set(rows)) == len(rows)


def test_walk_stays_on_edges(df, spark):
    """A walk of one start only reaches what shares its group, so sampled groups come in company."""
    got = S.restore(df, S.walk_sample(df, ["g"], 0.1, length=6, stop=0.0, seed=5)).groupBy("g").count().collect()
    alone = [r for r in got if r["count"] == 1]
    assert len(alone) <= 1


def test_bfs_takes_whole_neighbourhoods(df):
    got = S.restore(df, S.bfs_sample(df, ["g"], 0.1, length=2, seed=1)).groupBy("g").count().collect()
    assert all(r["count"] == 4 for r in got)


def test_uniform_and_exact(df):
    a = {r[TID] for r in S.uniform_sample(df, "r", 0.3, 1).collect()}
    assert a == {r[TID] for r in S.uniform_sample(df, "r", 0.3, 1).collect()} and 30 < len(a) < 90
    assert S.exact_sample(df, "r", 10).count() == 10 and S.uniform_sample(df, "r", 1.0).count() == 200


def test_power_law():
    slope, lo, hi, beta = S.estimate_power_law([(c, round(10_000 * c**-2)) for c in range(1, 20)])
    assert abs(slope - 2) < 0.05 and (lo, hi) == (1, 19) and 0 < beta < 1


def test_sizes():
    assert S.uniform_size(10**9, 0.05, 0.05) == math.ceil(math.log(40) / 0.005)
    assert S.uniform_size(10, 0.05, 0.05) == 10
    with pytest.raises(ValueError):
        S.uniform_size(10, 0.1, 0.1, "other")


def test_the_bfs_variant_takes_whole_neighbourhoods_of_all_hops(spark):
    from rulesieve.plans import discover as D

    rows = Catalog(spark).add("r", spark.createDataFrame([(i, i // 100, i // 2, (i + 1) // 2) for i in range(400)], "id int, g int, a int, b int"), ["id"])["r"]
    cfg = D.variant("bfs", D.DiscoveryConfig(ratio=0.05))
    got = D.sample_rows(rows, "r", ["g"], cfg, 1, S.position_lists(rows, ["g"])).groupBy("g").count().collect()
    assert got and all(r["count"] == 100 for r in got)
    # Neighbours in a chain: three hops to either side.
    ids = {r.id for r in D.sample_rows(rows, "r", ["a", "b"], cfg, 1, S.position_lists(rows, ["a", "b"])).collect()}
    starts = [i for i in ids if i - 1 not in ids]
    assert starts and all({i, i + 1, i + 2, i + 3} <= ids for i in starts)
