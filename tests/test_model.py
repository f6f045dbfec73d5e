import pytest

from rulesieve.model import AttrCmp, ConstCmp, ModelCmp, Rule, build_tableaux, canonical, cfd, dc, expand_tableau, fd, from_pattern, parse_rule, pattern_class, precedes, same, to_pattern

TEXTS = [
    "site(t) & site(s) & t.postcode = s.postcode -> t.city = s.city",
    "site(t) & t.country = 'it''s & so' & t.n = 3 -> t.city = 'B'",
    "staff(t) & site(s) & t.sid = s.sid & match@0.5(t.name, s.name) -> t.street = s.street",
    "site(t) & site(s) & t.a <> s.a & t.b = _ -> t.c <> s.c",
]


@pytest.mark.parametrize("text", TEXTS)
def test_text_round_trip(text):
    r = parse_rule(text)
    assert parse_rule(str(r)) == r


def test_unbound_variable():
    with pytest.raises(ValueError):
        parse_rule("site(t) & t.a = s.a -> t.b = s.b")


def test_pattern_round_trip_and_class():
    r = parse_rule("w(t) & t.a = 1 & t.b = 'x' -> t.c = 'y'")
    p = to_pattern(r)
    assert "_" in str(p.shape) and from_pattern(p) == r
    assert pattern_class(r) == "constant" and pattern_class(fd("w", ["a"], "b")) == "variable"


def test_tableau_groups_rules_that_differ_in_constants():
    rules = [parse_rule(f"w(t) & t.a = {k} -> t.c = 'v{k}'") for k in range(3)] + [fd("w", ["a"], "b")]
    tabs = build_tableaux(rules)
    assert sorted(len(t.rows) for t in tabs) == [1, 3]
    assert sorted(str(r) for t in tabs for r in expand_tableau(t)) == sorted(map(str, rules))


def test_canonical_is_blind_to_names():
    a = parse_rule("w(t) & w(s) & t.a = s.a & t.b = 1 -> t.c = s.c")
    b = parse_rule("w(x) & w(y) & y.a = x.a & y.b = 1 -> x.c = y.c")
    assert canonical(a) == canonical(b)
    assert canonical(a) != canonical(parse_rule("w(t) & w(s) & t.a = s.a -> t.c = s.c"))


def test_order_and_shapes():
    small, large = fd("w", ["a"], "c"), fd("w", ["a", "b"], "c")
    assert precedes(small, large) and not precedes(large, small) and not precedes(small, small)
    assert cfd("w", ["a"], "c", {"b": 1}).body == {same("a"), ConstCmp("t", "b", 1), ConstCmp("s", "b", 1)}
    assert dc("w", [same("a"), same("c", "<>")]) == fd("w", ["a"], "c")
    assert AttrCmp("t", "a", "s", "a") == AttrCmp("s", "a", "t", "a")
    assert Rule((("t", "w"), ("s", "w")), frozenset({same("a")}), same("a")).trivial
    assert str(ModelCmp("m@1", "t", "a", "s", "b")) == "m@1(t.a, s.b)"
