"""Constants that cannot reach the least support are left out before templates are counted; nothing else changes."""

from rulesieve.operators import constants as C


def _rows(spark):
    return spark.range(240).selectExpr("id AS __tid", "id % 6 AS k", "if(id % 6 % 2 = 0, 'even', 'odd') AS par", "if(id % 9 = 0, null, id % 4) AS z", "id div 9 AS w", "if(id < 200, 'a', concat('b', id)) AS u")


def test_pruned_recovery_finds_the_same(spark, monkeypatch):
    df, attrs = _rows(spark), ["k", "par", "z", "w", "u"]
    templates = C.mine_templates(df, "toy", attrs, ["par", "z"])
    for least in (30, 50, 100):
        of = lambda t: least if t.unary else least * (least - 1)
        want = C.resume(df, templates, attrs, 1, 0.9, 1, of, 2)
        sizes = []
        items = C.template_items
        monkeypatch.setattr(C, "template_items", lambda d, t, c=None: sizes.append((len(t), items(d, t, c).count(), items(d, t).count())) or items(d, t, c))
        got = C.resume(df, templates, attrs, 1, 0.9, 1, of, 2, least)
        monkeypatch.undo()
        assert sorted(map(str, got)) == sorted(map(str, want))
        assert all(own <= every for _, own, every in sizes) and sum(x[1] for x in sizes) < 0.7 * sum(items(df, templates).count() for _ in sizes)
    assert C.constants_of(df, attrs, 100) == {"k": [], "par": ["even", "odd"], "z": [], "w": [], "u": ["a"]}
    monkeypatch.setattr(C, "MOST_CONSTANTS", 1)
    assert "par" not in C.constants_of(df, attrs, 100)


def test_templates_with_a_valuation(spark):
    df, attrs = _rows(spark), ["k", "par", "z", "w", "u"]
    every = [C.Template("toy", e, (f,), h, head_fixed=not e) for h in ("par", "z") for f in attrs if f != h for e in [(), *((x,) for x in attrs if x not in (f, h))]]
    want = []
    for t in every:
        groups = df.dropna(subset=[*t.fixed, *t.equal, t.head]).groupBy(*t.fixed, *t.equal, t.head).count()
        if groups.filter("count > 1").count() or t.unary and groups.count():
            want.append(t)
    assert C.valid_templates(df, every) == want


def test_template_items_are_counted_valuations(spark):
    # Each valuation is one row with its count, not a row for each tuple; the counts are those of plain groups.
    df, attrs = _rows(spark), ["k", "par", "z", "w", "u"]
    every = [C.Template("toy", e, (f,), h, head_fixed=not e) for h in ("par", "z") for f in attrs if f != h for e in [(), *((x,) for x in attrs if x not in (f, h))]]
    got = [(r.k, r.unary, tuple(r.fixed), tuple(r.equal), r["head"], r.n) for r in C.template_items(df, every, {"par": ["even"], "w": []}).collect()]
    want = []
    rows = [{a: None if r[a] is None else str(r[a]) for a in attrs} for r in df.collect()]
    for k, t in enumerate(every):
        counts = {}
        for r in rows:
            key = tuple(r[a] for a in t.fixed), tuple(r[a] for a in t.equal), r[t.head]
            if None not in key[0] + key[1] and t.fixed[0] != "w" and (t.fixed[0] != "par" or key[0] == ("even",)):
                counts[key] = counts.get(key, 0) + 1
        want += [(k, t.unary, *key, n) for key, n in counts.items()]
    assert sorted(got, key=str) == sorted(want, key=str)
    assert len(got) < 0.5 * sum(x[-1] for x in got)


def test_no_set_is_counted_that_a_pair_tells_of(spark, monkeypatch):
    # Two rows agree on all of a and b; with c no two rows do, so only sets with c are counted.
    df = spark.createDataFrame([(0, 1, 1, 1), (1, 1, 1, 2), (2, 1, 2, 3), (3, None, 2, 4)], "__tid long, a int, b int, c int")
    asked, squares = [], C.set_squares
    monkeypatch.setattr(C, "set_squares", lambda d, sets, by=(): asked.extend(sets) or squares(d, sets, by))
    two = C.Template("toy", ("a",), ("b",), "b")
    assert C.valid_templates(df, [two]) == [two] and not asked
    three = [C.Template("toy", ("a",), ("b",), "c"), C.Template("toy", (), ("c",), "a", True)]
    assert C.valid_templates(df, [two, *three]) == [two, three[1]]
    assert frozenset("abc") in asked
