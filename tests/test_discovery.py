"""The parts of discovery that reuse, balance, bound and resume work."""

from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from rulesieve.operators import constants as C
from rulesieve.operators import evidence as E
from rulesieve.operators import gate as G
from rulesieve.operators import lattice as L
from rulesieve.operators import sampling as S
from rulesieve.plans import discover as D
from rulesieve.sources.catalog import TID, Catalog

ATTRS = ["k", "par", "z", "w"]


@pytest.fixture(scope="module")
def df(spark):
    rows = [(i, i % 6, "even" if i % 6 % 2 == 0 else "odd", i % 4, i // 9) for i in range(72)]
    return Catalog(spark).add("toy", spark.createDataFrame(rows, "id int, k int, par string, z int, w int"), ["id"])["toy"].select(TID, *ATTRS)


def test_rewards_by_jobs_equal_rewards_on_the_driver(df):
    masks = E.evidence(df.withColumn("round", F.lit(0)), ATTRS, ["round"]).persist()
    own = G.RuleEnv.of([(r["mask"], int(r.n)) for r in masks.collect()], 4, 5, 0.9, 3)
    for env in (G.JobEnv.on_evidence(masks, 0, 4, 5, 0.9, 3), G.JobEnv.on_data(df, ATTRS, 5, 0.9, 3)):
        asked = [(b, h) for h in range(4) for b in range(16) if not b >> h & 1]
        assert env.measure(*zip(*asked)) == own.measure(*zip(*asked))
        assert env.jobs == 1 and env.step_batch([0, 1], [2, 2], [1, 1])[0] == [4, 5]
        assert env.jobs == 1  # both were counted before
    a = G.pretrain(G.JobEnv.on_data(df, ATTRS, 5, 0.9, 3), [1], 8, steps=2, hidden=16)
    b = G.pretrain(G.RuleEnv.of([(r["mask"], int(r.n)) for r in masks.collect()], 4, 5, 0.9, 3), [1], 8, steps=2, hidden=16)
    assert a.labels == b.labels and a.losses == pytest.approx(b.losses)


def test_known_supports_are_not_counted_again_and_units_can_be_dealt(df):
    masks = E.evidence(df.withColumn("round", F.lit(0)), ATTRS, ["round"]).persist()
    plain, again, dealt = L.Counters(), L.Counters(), L.Counters()
    first = L.mine_supersteps(masks, [0], [0, 1], range(4), 5, 0.9, 2, work=plain)
    known = {(0, 1, 1 << p): v for p in (0, 2, 3) for v in [L.evaluate_level(masks, [(0, 1, 1 << p)], masks.sparkSession)[0, 1, 1 << p]]}
    assert L.mine_supersteps(masks, [0], [0, 1], range(4), 5, 0.9, 2, work=again, known=known) == first
    assert again.reused == 3 and again.candidates == plain.candidates
    for parts in (1, 3, 50):
        assert L.mine_supersteps(masks, [0], [0, 1], range(4), 5, 0.9, 2, work=dealt, parts=parts) == first


def test_variants_find_the_same_rules_on_all_data(df):
    cfg = D.DiscoveryConfig(sampler=None, rounds=1, epochs=3, sequences=8, sigma=1e-3)
    base = D.discover(df, "toy", ATTRS, ["par", "z"], cfg)
    assert base.rules and base.report.jobs["mine"] >= 1
    for change in ({"parts": 3}, {"gate": True, "prune_conf": 1.1, "fine_sequences": 4}, {"gate": True, "prune_conf": 1.1, "gate_jobs": True}, {"most_relevant": 3}, {"mode": "local"}):
        got = D.discover(df, "toy", ATTRS, ["par", "z"], replace(cfg, **change))
        assert (got.rules, got.patterns) == (base.rules, base.patterns), change
    reused = D.discover(df, "toy", ATTRS, ["par", "z"], replace(cfg, gate=True, prune_conf=1.1))
    assert reused.report.work.reused > 0 and reused.rules == base.rules


def test_hopeless_rules_are_not_validated(df):
    cfg = D.DiscoveryConfig(sampler="uniform", ratio=0.9, rounds=1, sigma=0.2, sigma_mode="theorem", recover=False)
    got = D.discover(df, "toy", ATTRS, ["par"], cfg)
    assert got.report.work.pruned_by_bound > 0 and all(s >= 0.2 * 72 * 72 for s, _ in got.measured.values())


def test_wide_schemas_are_mined_by_groups(spark):
    wide = spark.range(60).selectExpr("id AS __tid", "id % 6 AS h", *[f"id % {2 + i % 4} AS a{i}" for i in range(70)])
    attrs = ["h", *[f"a{i}" for i in range(70)]]
    got = D.discover(wide, "wide", attrs, ["h"], D.DiscoveryConfig(sampler=None, rounds=1, max_len=1, delta=0.3, recover=False, gate=True))
    assert {next(iter(r.body)).la for r in got.rules} == {f"a{i}" for i in range(70) if i % 4 < 2}  # periods 2 and 3
    assert all(s >= 0.3 * b for s, b in got.measured.values())


def slow_constants(rows, attrs, head, sigma, delta, least, max_len, must):
    """Minimal unary constant rules by counting every set of (attribute, value) with one of the attributes ``must``."""
    from itertools import combinations

    found = []
    for k in range(1, max_len + 1):
        for names in (c for c in combinations([a for a in attrs if a != head], k) if must & set(c)):
            for values in {tuple(r[a] for a in names) for r in rows}:
                own = [r for r in rows if tuple(r[a] for a in names) == values]
                for h in {r[head] for r in own}:
                    s = sum(r[head] == h for r in own)
                    fixed = frozenset(zip(names, values))
                    if s >= sigma and len(own) >= least and s >= delta * len(own) and not any(f < fixed and x == h for f, x in found):
                        found.append((fixed, h))
    return {(frozenset((a, str(v)) for a, v in f), str(h)) for f, h in found}


def test_recovery_resumes_where_a_template_is_not_enough(df):
    rows = [r.asDict() for r in df.collect()]
    for start, least in (("z", "w"), 3), (("w",), 1):
        got = C.resume(df, [C.Template("toy", (), (a,), "par", True) for a in start], ATTRS, 1, 0.9, least, lambda t, least=least: least, 2)
        assert {(p.fixed, p.head_value) for p in got} == slow_constants(rows, ATTRS, "par", least, 0.9, least, 2, set(start))
    assert any(len(p.fixed) == 2 for p in got)
    pairs = C.resume(df, [C.Template("toy", ("z",), ("w",), "par")], ATTRS, 1, 0.9, 1, lambda t: 1, 3)
    assert all(p.supp >= 0.9 * p.body_supp and p.supp >= 1 for p in pairs)


def test_steps_and_neighbourhoods(spark):
    df = spark.range(30).selectExpr("id AS __tid", "id div 3 AS a", "id % 5 AS b")
    lists = S.position_lists(df, ["a"])
    going = df.select(F.lit(0).alias("round"), F.col(TID).alias("walk"), F.col(TID).alias("tid"))
    moved = S.advance(going, lists, 1).collect()
    assert len(moved) == 30 and all(r.tid // 3 == r.walk // 3 and r.tid != r.walk for r in moved)
    seen = S.neighbourhood(going.filter("tid = 0"), S.position_lists(df, ["a", "b"]), 2).collect()
    near = lambda xs: {y for x in xs for y in range(30) if x // 3 == y // 3 or x % 5 == y % 5}
    assert {r.tid for r in seen if r.step <= 1} == near({0}) and {r.tid for r in seen} == near(near({0}))


def test_a_walk_sample_reaches_its_size(spark):
    alone = spark.range(40).selectExpr("id AS __tid", "id AS a")
    assert S.walk_sample(alone, ["a"], 0.9, seed=3).count() >= 36  # no tuple has a neighbour, so starts alone fill it
    parts = S.stratified_sample(alone.withColumn("s", F.col(TID) % 2), "s", {0: 1.0, 1: 0.0})
    assert sorted(r[TID] for r in parts.collect()) == list(range(0, 40, 2))
