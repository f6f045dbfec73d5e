"""Collective counting and discovery against plain loops over all valuations."""

import random
from itertools import product

import pytest

from rulesieve.model import AttrCmp, ConstCmp, ModelCmp, Rule, parse_rule
from rulesieve.operators import apply as A
from rulesieve.operators import evidence as E
from rulesieve.operators import lattice as L
from rulesieve.operators import sampling as S
from rulesieve.operators import support as U
from rulesieve.plans import collective as K
from rulesieve.plans import discover as D
from rulesieve.plans.experiments import ALL
from rulesieve.sources.catalog import Catalog, catalog

ROWS = {
    "r": [(i, i % 3, (i * 7) % 4 if i % 5 else None, "xyz"[i % 3]) for i in range(9)],
    "q": [(i, (i * 5) % 3, (i * 3) % 5, "xy"[i % 2]) for i in range(7)],
}
STORE = [(i, j) for i in range(9) for j in range(9) if i != j and (i + j) % 4 == 0]


@pytest.fixture(scope="module")
def cat(spark):
    out = Catalog(spark)
    for name, rows in ROWS.items():
        out.add(name, spark.createDataFrame(rows, "id long, a long, b long, c string"), ["id"])
    return out


@pytest.fixture(scope="module")
def stores(spark):
    return {"near@1": spark.createDataFrame(STORE, "ltid long, rtid long").persist()}


def plain(rule, preds, mode="ordered"):
    """Distinct valuations of the head's variables, by trying all tuples."""
    names, at = [v for v, _ in rule.atoms], {"id": 0, "a": 1, "b": 2, "c": 3}
    heads = rule.head_vars
    rel = rule.relation

    def holds(p, row):
        if isinstance(p, ModelCmp):
            return (row[p.left][0], row[p.right][0]) in set(STORE)
        x = row[p.left][at[p.la]] if isinstance(p, AttrCmp) else row[p.var][at[p.attr]]
        y = row[p.right][at[p.ra]] if isinstance(p, AttrCmp) else p.value
        return x is not None and y is not None and ((x == y) if p.op == "=" else (x != y))

    found = set()
    for rows in product(*(ROWS[r] for _, r in rule.atoms)):
        row = dict(zip(names, rows))
        if all(holds(p, row) for p in preds):
            found.add(tuple(row[h][0] for h in heads))
    if len(heads) == 2 and rel[heads[0]] == rel[heads[1]] and mode != "all":
        found = {x for x in found if x[0] != x[1]}
    return len(found)


RULES = [
    "r(t) & r(s) & r(u) & t.a = u.a & u.b = s.b -> t.c = s.c",
    "r(t) & r(s) & q(u) & t.a = u.a & u.b = s.b -> t.c = s.c",
    "r(t) & r(s) & q(u) & q(v) & t.a = u.a & u.b = v.b & v.a = s.a -> t.c = s.c",
    "r(t) & r(s) & q(u) & q(v) & t.a = u.a & u.c = v.c & v.a = s.b & t.b = s.b -> t.c = s.c",
    "r(t) & r(s) & q(u) & t.a = u.a -> t.c = s.c",
    "r(t) & r(s) & q(u) & u.a = 5 -> t.c = s.c",
    "r(t) & r(s) & q(u) & u.a = 1 -> t.c = s.c",
    "r(t) & r(s) & r(u) & t.a <> u.a & u.b = s.b -> t.c = s.c",
    "r(t) & r(s) & r(u) & t.a = u.a & t.b = u.b & u.a = s.a -> t.c <> s.c",
    "r(t) & q(s) & r(u) & t.a = u.a & u.b = s.b -> t.c = s.c",
    "r(t) & q(u) & t.a = u.a & u.c = 'x' -> t.c = 'y'",
    "r(t) & r(s) & q(u) & q(v) & q(w) & u.a = v.a & v.b = w.b & w.c = u.c & t.a = s.a -> t.c = s.c",
    "r(t) & r(s) & r(u) & near@1(t.id, u.id) & u.a = s.a -> t.c = s.c",
    "r(t) & r(s) & r(u) & near@1(t.id, u.id) & near@1(u.id, s.id) & t.a <> s.a -> t.c = s.c",
    "r(t) & r(s) & r(u) & t.a = u.a & u.a = s.a -> near@1(t.id, s.id)",
    "r(t) & r(s) & r(u) & r(v) & t.a = u.b & u.a = v.b & v.a = s.b -> t.c = s.c",
    "r(t) & r(s) & r(u) & t.a <> u.b -> t.c = s.c",
]


@pytest.mark.parametrize("text", RULES)
@pytest.mark.parametrize("mode", ["ordered", "all"])
def test_collective_counts_equal_all_valuations(cat, stores, text, mode):
    rule = parse_rule(text)
    got = U.SupportPlanner(cat, stores, mode).measure(rule).first()
    assert (int(got.supp), int(got.body_supp)) == (plain(rule, rule.body | {rule.head}, mode), plain(rule, rule.body, mode))


def test_random_bodies_equal_all_valuations(cat, stores):
    rng = random.Random(5)
    planner = U.SupportPlanner(cat, stores)
    asked = {}
    for k in range(24):
        atoms = (("t", "r"), ("s", rng.choice("rq")), ("u", rng.choice("rq")), ("v", "q"))
        names = [v for v, _ in atoms]
        body = set()
        for _ in range(rng.randint(1, 4)):
            x, y = rng.sample(names, 2)
            kind = rng.random()
            body.add(ConstCmp(x, "a", rng.randint(0, 2)) if kind < 0.15 else AttrCmp(x, rng.choice("ab"), y, rng.choice("ab"), "<>" if kind > 0.9 else "="))
        rule = K.rule_of(atoms, body, AttrCmp("t", "c", "s", "c"))
        if rule.head not in body:
            asked[k] = rule
    got = K.measure(planner, list(asked.values()))
    for rule in asked.values():
        assert got[rule] == (plain(rule, rule.body | {rule.head}), plain(rule, rule.body)), str(rule)


def test_mining_finds_what_all_bodies_give(cat, stores):
    atoms = (("t", "r"), ("s", "r"), ("u", "q"))
    head = AttrCmp("t", "c", "s", "c")
    space = K.Space({"r": ["a", "b"], "q": ["a"]}, ops=("=", "<>"), models=[("near@1", "r", "id", "r", "id")])
    preds = K.predicates(cat, atoms, space)
    got = K.mine(U.SupportPlanner(cat, stores), atoms, [head], preds, lambda h: 2, 0.8, 2).rules
    from rulesieve.plans.brute_sql import bodies

    valid = {}
    for text, body in bodies(atoms, head, preds, 2).items():
        rule = K.rule_of(atoms, body, head)
        s, b = plain(rule, rule.body | {head}), plain(rule, rule.body)
        if s >= 2 and s >= 0.8 * b:
            valid[text] = (s, b, body)
    small = {t for t, (_, _, body) in valid.items() if len(body) == 1}
    from rulesieve.model import canonical

    want = {t: (s, b) for t, (s, b, body) in valid.items() if len(body) == 1 or not any(str(canonical(K.rule_of(atoms, {p}, head))) in small for p in body)}
    assert want and {str(r): v for r, v in got.items()} == want


def test_samples_of_several_relations_keep_what_belongs_together(spark, sf):
    cat = catalog(spark, sf, "order_wide", "customer")
    space = K.Space({"order_wide": ["o_custkey"], "customer": ["c_custkey"]}, links=[(("order_wide", "o_custkey"), ("customer", "c_custkey"))])
    (part,) = K.sampled(cat, space, D.DiscoveryConfig(ratio=0.2), 1)
    n = sum(df.count() for df in cat.relations.values())
    got = sum(df.count() for df in part.relations.values())
    assert 0.2 * n <= got <= 0.2 * n + 5
    met = part["order_wide"].join(part["customer"], part["order_wide"].o_custkey == part["customer"].c_custkey).count()
    alone = S.uniform_sample(cat["order_wide"], "a", 0.2).join(S.uniform_sample(cat["customer"], "b", 0.2), cat["order_wide"].o_custkey == cat["customer"].c_custkey).count()
    assert met > alone


def test_rules_of_samples_are_validated_on_all_data(spark, sf):
    from rulesieve.plans import experiments as X

    cat = catalog(spark, sf, "order_wide")
    truth = K.discover_collective(cat, X.THREE_ATOMS, [X.THREE_HEAD], X.THREE_SPACE, ALL, max_len=2)
    got = K.discover_collective(cat, X.THREE_ATOMS, [X.THREE_HEAD], X.THREE_SPACE, D.DiscoveryConfig(ratio=0.3, rounds=1), max_len=2)
    assert set(map(str, got.measured)) <= set(map(str, truth.measured)) | {str(r) for r in got.measured if len(r.body) > 1}
    assert any("order_wide_2" in str(r) for r in truth.rules) and got.rules and got.cover


@pytest.mark.parametrize("names", [("c", "n", "mask"), ("u", "p", "round"), ("sign", "__n", "supp"), ("l", "r", "set")])
def test_attributes_may_have_any_names(spark, names):
    x, y, z = names
    rows = [(i, i % 2, i % 3, i % 4 if i % 5 else None) for i in range(24)]
    base = spark.createDataFrame(rows, "id long, a long, b long, d long")
    ref = Catalog(spark).add("x", base, ["id"])["x"]
    own = Catalog(spark).add("x", base.toDF("id", x, y, z), ["id"])["x"]
    for split in (None, ([], ["a", "b", "d"]), (["a", "b", "d"], [])):
        rename = dict(zip("abd", names))
        masks = lambda df, attrs, sp: sorted((r["mask"], int(r.n)) for r in E.evidence(df, attrs, split=sp).collect())
        assert masks(own, list(names), split and tuple([rename[a] for a in s] for s in split)) == masks(ref, ["a", "b", "d"], split)
    counts = lambda df, a, b, d: [tuple(r)[2:4] for r in U.confidences(df, [([a], b), ([a, d], b), ([d], a)]).orderBy("body", "head").collect()]
    assert sorted(counts(own, *names)) == sorted(counts(ref, *"abd"))
    assert U.group_confidence(own, [x], y).first() == U.group_confidence(ref, ["a"], "b").first()
    fixed = A.repair_majority(own, [x], y).select("id", y).collect()
    assert sorted(map(tuple, fixed)) == sorted(map(tuple, A.repair_majority(ref, ["a"], "b").select("id", "b").collect()))
    assert A.detect_errors(own, [x, z], y).count() == A.detect_errors(ref, ["a", "d"], "b").count()
    assert L.split_heavy_unit(own, x, y, 3).first() == L.split_heavy_unit(ref, "a", "b", 3).first()


def test_evidence_refuses_what_would_be_quadratic(spark):
    wide = spark.range(64).selectExpr("id AS __tid", *[f"id % 2 AS a{i}" for i in range(9)])
    with pytest.raises(E.TooManyAttributes):
        E.evidence(wide, [f"a{i}" for i in range(9)], split=([], [f"a{i}" for i in range(9)]))
    with pytest.raises(E.TooManyAttributes):
        E.evidence(wide, [f"x{i}" for i in range(64)])
    got = U.set_squares(wide, [frozenset([f"a{i}" for i in range(9)]), frozenset(["a0"]), frozenset()]).collect()
    assert {r["set"]: int(r.supp) for r in got} == {0: 2 * 32 * 31, 1: 2 * 32 * 31, 2: 64 * 63}


def test_more_sets_than_a_mask_has_bits(spark):
    wide = spark.range(40).selectExpr("id AS __tid", *[f"id % {2 + i % 3} AS a{i}" for i in range(70)])
    rules = [([f"a{i}"], f"a{(i + 3) % 70}") for i in range(70)]
    got = {(r.body, r["head"]): (int(r.body_supp), int(r.supp)) for r in U.confidences(wide, rules).collect()}
    assert len(got) == 70 and all(s <= b for b, s in got.values())
    assert got["a0", "a3"] == (2 * 20 * 19, 2 * 20 * 19)


def test_position_lists_number_split_groups(spark, monkeypatch):
    df = spark.range(500).selectExpr("id AS __tid", "id % 2 AS a", "id AS b", "if(id < 490, null, 1) AS c")
    monkeypatch.setattr(S, "LIST_ROWS", 30)
    rows = S.position_lists(df, ["a", "b", "c"]).collect()
    by = {}
    for r in rows:
        by.setdefault((r.attr, r.value), []).append(r)
    assert {k: len(v) for k, v in by.items()} == {("a", "0"): 250, ("a", "1"): 250, ("c", "1"): 10}
    assert all(sorted(r.pos for r in v) == list(range(1, len(v) + 1)) and {r["size"] for r in v} == {len(v)} for v in by.values())
