"""Kernels against brute force over small random relations."""

import itertools
import random

import pytest

from rulesieve.model import ConstCmp, ModelCmp, Rule, fd, parse_rule
from rulesieve.operators import evidence as E
from rulesieve.operators import lattice as L
from rulesieve.operators import support as U
from rulesieve.sources.catalog import TID, Catalog

ROWS = [(i, random.Random(i).choice([None, 1, 2, 3]), random.Random(i + 99).choice("xyz"), random.Random(i + 7).choice([1, 2]), random.Random(i + 3).choice("pq")) for i in range(40)]
OTHER = [(100 + i, random.Random(i + 5).choice([None, 1, 2]), random.Random(i + 17).choice("xy")) for i in range(15)]


@pytest.fixture(scope="module")
def cat(spark):
    c = Catalog(spark)
    c.add("w", spark.createDataFrame(ROWS, "id int, a int, b string, c int, d string"), ["id"])
    return c.add("o", spark.createDataFrame(OTHER, "id int, e int, f string"), ["id"])


def brute(rule: Rule, preds, mode="ordered"):
    tables = {"w": [dict(zip(("id", "a", "b", "c", "d"), r)) for r in ROWS], "o": [dict(zip(("id", "e", "f"), r)) for r in OTHER]}
    names = [v for v, _ in rule.atoms]
    seen = set()
    for pick in itertools.product(*(tables[r] for _, r in rule.atoms)):
        val = dict(zip(names, pick))
        ok = True
        for p in preds:
            x = val[p.left][p.la] if hasattr(p, "left") else val[p.var][p.attr]
            if type(p).__name__ == "WildcardCmp":
                ok = x is not None
            else:
                y = val[p.right][p.ra] if hasattr(p, "left") else p.value
                ok = x is not None and y is not None and ((x == y) == (p.op == "="))
            if not ok:
                break
        if ok:
            ids = tuple((rule.relation[v], val[v]["id"]) for v in rule.head_vars)
            if mode == "all" or len(ids) < 2 or ids[0] != ids[1]:
                seen.add(ids)
    return len(seen)


RULES = [
    "w(t) & w(s) & t.a = s.a -> t.b = s.b",
    "w(t) & w(s) & t.a = s.a & t.c = s.c -> t.b = s.b",
    "w(t) & w(s) & t.a = s.c -> t.b = s.b",
    "w(t) & w(s) & t.a <> s.a -> t.b = s.b",
    "w(t) & w(s) & t.a <> s.a & t.c = s.c -> t.b <> s.b",
    "w(t) & w(s) & t.a = s.a & t.b = 'x' -> t.c = s.c",
    "w(t) & w(s) & t.a = s.a & t.b = 'x' & s.b = 'x' -> t.c = s.c",
    "w(t) & o(s) & t.a = s.e -> t.b = s.f",
    "w(t) & t.a = 1 -> t.b = 'x'",
    "w(t) & w(s) & o(u) & t.a = u.e & s.b = u.f -> t.c = s.c",
    "w(t) & w(s) & w(u) & t.a = u.a & s.c = u.c -> t.b = s.b",
    "w(t) & w(s) & o(u) & o(v) & t.a = u.e & s.a = v.e & u.f = v.f -> t.d = s.d",
    "w(t) & w(s) & o(u) & u.e = 2 & t.a = s.a -> t.d = s.d",
]


@pytest.mark.parametrize("text", RULES)
@pytest.mark.parametrize("mode", ["ordered", "all"])
def test_kernels_equal_brute_force(cat, text, mode):
    rule = parse_rule(text)
    plan = U.SupportPlanner(cat, mode=mode)
    got = plan.measure(rule).first()
    assert (int(got.body_supp), int(got.supp)) == (brute(rule, rule.body, mode), brute(rule, rule.body | {rule.head}, mode))


def test_unordered_is_half(cat):
    rule = parse_rule(RULES[0])
    assert 2 * U.SupportPlanner(cat, mode="unordered").count(rule, rule.body).first().supp == U.SupportPlanner(cat).count(rule, rule.body).first().supp


def test_key_equality_is_empty_when_ordered(cat):
    rule = parse_rule("w(t) & w(s) & t.id = s.id -> t.b = s.b")
    assert U.SupportPlanner(cat).count(rule, rule.body).first().supp == 0
    assert U.SupportPlanner(cat).measure(rule).first().conf is None


def test_model_kernel_reads_the_store(cat, spark):
    store = spark.createDataFrame([(0, 1, 1.0), (1, 0, 1.0), (2, 3, 0.9), (3, 2, 0.9), (4, 4, 1.0)], "ltid int, rtid int, score double")
    rule = Rule((("t", "w"), ("s", "w")), frozenset({ModelCmp("m", "t", "b", "s", "b")}), fd("w", ["a"], "c").head)
    assert U.SupportPlanner(cat, {"m": store}).count(rule, rule.body).first().supp == 4


def test_anti_monotone_and_bound(cat):
    small, large = parse_rule(RULES[0]), parse_rule(RULES[1])
    plan = U.SupportPlanner(cat)
    a, b = plan.measure(small).first(), plan.measure(large).first()
    assert a.supp >= b.supp and a.body_supp >= b.body_supp
    assert U.upper_bound(cat, large, plan).first().bound >= b.supp


@pytest.mark.parametrize("budget", [0, 2, 10_000])
def test_evidence_does_not_depend_on_the_split(cat, budget):
    attrs = ["a", "b", "c", "d"]
    df = cat["w"]
    want = {r["mask"]: int(r.n) for r in E.evidence_all_pairs(df, attrs).collect()}
    got = {r["mask"]: int(r.n) for r in E.evidence(df, attrs, (), E.split_attributes(df, attrs, (), budget)).collect()}
    assert got == want
    assert E.support_of(E.evidence(df, attrs), 1).first().supp == U.group_square(df, ["a"]).first().supp


def test_miners_agree(cat, spark):
    from rulesieve.operators import baselines as B

    attrs, df = ["a", "b", "c", "d"], cat["w"]
    masks = [(r["mask"], int(r.n)) for r in E.evidence(df, attrs).collect()]
    local = {(m.body, m.head, m.supp, m.body_supp) for m in L.mine_local(masks, [1, 2], range(4), 2, 0.4, 3)}
    from pyspark.sql import functions as F

    steps = {(m.body, m.head, m.supp, m.body_supp) for p in (None, 3) for m in L.mine_supersteps(E.evidence(df.withColumn("round", F.lit(0)), attrs, ["round"]), [0], [1, 2], range(4), 2, 0.4, 3, parts=p)}
    brute_ = {(sum(1 << attrs.index(a) for a in b), attrs.index(h), s, n) for b, h, s, n in B.brute_force(df, attrs, ["b", "c"], 2, 0.4, 3)}
    groups = {(sum(1 << attrs.index(a) for a in b), attrs.index(h), s, n) for b, h, s, n in L.mine_by_groups(df, ["b", "c"], attrs, 2, 0.4, 3)}
    assert local == steps == brute_ == groups and local


@pytest.mark.parametrize("h", [1, 3])
def test_heavy_unit_blocks_add_up(cat, h):
    got = L.split_heavy_unit(cat["w"].select("id", "a", "b"), "a", "b", h).first()
    want = U.group_confidence(cat["w"], ["a"], "b").first()
    assert (got.body_supp, got.supp) == (want.body_supp, want.supp)


def test_units():
    units = [(0, h, b) for h in range(3) for b in range(4)]
    dealt = L.assign_units(units, 5)
    assert sorted(u for part in dealt for u in part) == sorted(units) and max(map(len, dealt)) - min(map(len, dealt)) <= 1
    loads = L.balance_units([[(1, 5.0), (2, 4.0), (3, 3.0)], [], [(4, 1.0)]])
    assert all(loads) and sorted(i for x in loads for i, _ in x) == [1, 2, 3, 4]
    assert L.heavy_parts(100, 4) == 5


def test_gate_that_never_rejects_changes_nothing(cat):
    attrs = ["a", "b", "c", "d"]
    masks = [(r["mask"], int(r.n)) for r in E.evidence(cat["w"], attrs).collect()]
    free = L.mine_local(masks, [1], range(4), 2, 0.4, 3)
    assert free == L.mine_local(masks, [1], range(4), 2, 0.4, 3, gate=lambda h, b, later: later)
    assert ConstCmp("t", "a", 1).vars == ("t",) and TID in cat["w"].columns
