"""Constants, gate, discovery, rule use, functions and streams."""

from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from rulesieve.functions.sql import register_functions
from rulesieve.model import fd, parse_rule
from rulesieve.operators import apply as A
from rulesieve.operators import constants as C
from rulesieve.operators import gate as G
from rulesieve.operators import pair_models as M
from rulesieve.plans import discover as D
from rulesieve.sources import rules as SR
from rulesieve.sources.catalog import TID, Catalog, catalog, number_rows
from rulesieve.streaming import events as V


def toy(spark):
    rows = [(i, i % 5, "even" if i % 5 % 2 == 0 else "odd", i % 3, i // 2) for i in range(60)]
    return Catalog(spark).add("toy", spark.createDataFrame(rows, "id int, k int, par string, z int, pair int"), ["id"])


def test_constant_recovery(spark):
    df = toy(spark)["toy"]
    got = C.recover(df, C.Template("toy", (), ("k",), "par", True), 1, 0.9).collect()
    assert {(r["values"][0], r.head_value) for r in got} == {(str(k), "even" if k % 2 == 0 else "odd") for k in range(5)}
    naive = C.recover(df, C.Template("toy", ("z",), ("k",), "par"), 1, 0.9, "all").collect()
    assert {tuple(r["values"]) for r in naive} == {tuple(r["values"]) for r in C.recover(df, C.Template("toy", ("z",), ("k",), "par"), 1, 0.9).collect()}


def test_templates_and_itemsets(spark):
    df = toy(spark)["toy"]
    ts = C.mine_templates(df, "toy", ["k", "par", "z"], ["par"])
    assert C.Template("toy", (), ("k",), "par", True) in ts and all(t.head == "par" for t in ts)
    free = {r["items"] for r in C.free_itemsets(df, ["k", "par"]).collect()}
    assert "k=1" in free and "k=1 & par=odd" not in free
    freq = {(r.attr, r["value"]) for r in C.frequent_constants(df, ["par", "k"], 0.5).collect()}
    assert freq == {("par", "even")}


def test_gate_learns_and_can_be_switched_off(spark):
    masks = [(0b0011, 50), (0b0100, 40), (0b0101, 30), (0b0000, 100), (0b1000, 60), (0b1010, 5)]
    env = G.RuleEnv.of(masks, 4, 5, 0.9, 3)
    t = G.pretrain(env, [1], 64, steps=3, hidden=32)
    assert np.isfinite(t.losses).all() and np.mean(t.losses[-10:]) < np.mean(t.losses[:10]) + 1
    assert (0, 0, 1, 0) in t.labels or (0, 0, 1, 1) in t.labels
    gate = G.fit_gate(t.labels, 4, epochs=150, rate=1e-3, hidden=32, prune_conf=0.5)
    ok = gate.accept([s for s, _, _, _ in t.labels], [a for _, a, _, _ in t.labels], [h for _, _, h, _ in t.labels])
    assert np.mean(ok == np.array([y for *_, y in t.labels], bool)) > 0.7
    gate.prune_conf = 1.1
    assert gate.as_gate()(1, 0, [0, 2, 3]) == [0, 2, 3]
    assert env.step_batch([0], [0], [1])[0] == [1] and env.asked == len(env.memory)


@pytest.mark.parametrize("settings", [{}, {"sampler": None, "rounds": 1}, {"sampler": "uniform", "ratio": 0.8, "mode": "local"}])
def test_discovery_finds_the_known_rule(spark, settings):
    df = toy(spark)["toy"]
    got = D.discover(df, "toy", ["k", "par", "z"], ["par"], replace(D.DiscoveryConfig(ratio=0.6, epochs=5, sequences=16), **settings))
    assert fd("toy", ["k"], "par") in got.rules and got.report.valid == len(got.rules)
    assert all(s >= 0.9 * b for s, b in got.measured.values())
    assert parse_rule("toy(t) & t.k = '1' -> t.par = 'odd'") in got.patterns


def test_no_recovery_is_a_part_of_recovery(spark):
    df = toy(spark)["toy"]
    cfg = D.DiscoveryConfig(sampler=None, rounds=1)
    a, b = D.discover(df, "toy", ["k", "par"], ["par"], cfg), D.discover(df, "toy", ["k", "par"], ["par"], replace(cfg, recover=False))
    assert a.rules == b.rules and not b.patterns and D.accuracy(a, b)["recall"] < 1


def test_violations_and_repair(spark):
    rows = [(1, "a", "x"), (2, "a", "x"), (3, "a", "y"), (4, "b", "z"), (5, None, "z"), (6, "c", None), (7, "c", "w")]
    cat = Catalog(spark).add("r", spark.createDataFrame(rows, "id int, k string, v string"), ["id"])
    rule = fd("r", ["k"], "v")
    assert sorted(map(tuple, A.violations(rule, cat).collect())) == [(1, 3), (2, 3), (3, 1), (3, 2), (6, 7), (7, 6)]
    assert not A.holds(rule, cat) and A.satisfies_all([parse_rule("r(t) & t.k = 'b' -> t.v = 'z'")], cat)
    assert [tuple(r) for r in A.detect_errors(cat["r"], ["k"], "v").collect()] == [(3, "y", "x")]
    fixed = {r.id: r.v for r in A.repair_majority(cat["r"], ["k"], "v").collect()}
    assert fixed[3] == "x" and fixed[5] == "z" and fixed[6] == "w"
    ents = {r.tid: r.entity for r in A.resolve_entities(cat["r"], [["k"], ["v"]]).collect()}
    assert ents == {1: 1, 2: 1, 3: 1, 4: 4, 5: 4, 6: 6, 7: 6}


def test_edit_model_finds_every_near_pair(spark):
    words = ["kitten", "kittens", "sitten", "mitten", "kiten", "dog", "dig", "do", "d"]
    cat = Catalog(spark).add("w", spark.createDataFrame(list(enumerate(words)), "id int, s string"), ["id"])
    got = {(r.ltid, r.rtid) for r in M.model_pairs(cat, M.edit_model(1), ("w", "s")).collect()}

    def lev(a, b):
        d = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            p, d[0] = d[0], i
            for j, y in enumerate(b, 1):
                p, d[j] = d[j], min(d[j] + 1, d[j - 1] + 1, p + (x != y))
        return d[-1]

    assert got == {(i, j) for i, a in enumerate(words) for j, b in enumerate(words) if i != j and lev(a, b) <= 1}


def test_row_numbers_are_dense(spark):
    got = number_rows(spark.createDataFrame([(i % 7, "x") for i in range(50)], "a int, b string"))
    assert sorted(r[TID] for r in got.collect()) == list(range(50))


def test_functions_and_sources(spark, tmp_path):
    register_functions(spark)
    assert spark.sql("SELECT token_jaccard('a b', 'B c') AS j").first().j == pytest.approx(1 / 3)
    assert spark.sql("SELECT vector_cosine(array(1D, 0D), array(1D, 1D)) AS c").first().c == pytest.approx(0.5**0.5)
    assert spark.sql("SELECT * FROM rule_parts('r(t) & t.a = 1 -> t.b = 2')").count() == 2
    assert spark.sql("SELECT entropy(v) AS e FROM VALUES ('a'), ('b') AS t(v)").first().e == pytest.approx(1.0)
    SR.register(spark)
    text = "r(t) & t.a = 1 -> t.b = 2\nr(t) & r(s) & t.a = s.a -> t.b = s.b"
    got = spark.read.format("rules").option("rules", text).option("parts", "2").load()
    assert sorted(r.kind for r in got.collect()) == ["constant", "variable"]
    SR.write_rules(got, str(tmp_path / "rules"))
    assert SR.read_rules(spark, str(tmp_path / "rules")).count() == 2
    SR.write_rule_text(got, str(tmp_path / "text"))
    assert {r.rule for r in SR.read_rule_text(spark, str(tmp_path / "text")).collect()} == {str(parse_rule(x)) for x in text.splitlines()}
    with pytest.raises(ValueError):
        SR.read_table(spark, "x", kind="csv")


def test_stream_support_equals_batch(spark, sf, tmp_path):
    src = str(tmp_path / "in")
    spark.read.parquet(f"{sf}/events.parquet").repartition(3).write.parquet(src)
    keep = V.SupportKeeper(str(tmp_path / "counts"), "user_id")
    q = V.event_stream(spark, src).writeStream.foreachBatch(keep).option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    q.awaitTermination()
    from rulesieve.operators.support import group_square

    assert keep.support == group_square(spark.read.parquet(src), ["user_id"]).first().supp


def test_stream_windows_equal_batch(spark, sf, tmp_path):
    src = str(tmp_path / "in")
    spark.read.parquet(f"{sf}/events.parquet").repartition(2).write.parquet(src)
    q = V.tumbling(V.event_stream(spark, src)).writeStream.format("memory").queryName("win").outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination()
    want = V.tumbling(spark.read.parquet(src).withColumn("ts", F.col("ts").cast("timestamp")))
    assert sorted(map(tuple, spark.table("win").collect())) == sorted(map(tuple, want.collect()))


def test_entry_module_without_the_other_subpackage(spark, sf):
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
    assert e.entry(spark).count() > 0
    assert {r.attr for r in e.queries()["support_single_predicate"](spark, sf).collect()} >= {"o_custkey"}
    assert catalog(spark, sf, "nation")["nation"].count() == 25


def test_queries_equal_their_sql(spark, sf):
    """A few of the registered queries against DuckDB; the driver compares them all."""
    import duckdb

    import __spark_entry__ as e

    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "orders", "documents", "labels", "conversations", "pages"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    for name in ("confidence_pairs", "support_three_vars", "support_neq", "levelwise_rules_documents", "evidence_masks", "dc_minimal", "recover_constants", "violations", "precision_recall"):
        got = e.queries()[name](spark, sf).toPandas()
        want = con.execute(e.oracle_sql()[name]).df()
        cols = sorted(got.columns)
        assert cols == sorted(want.columns)
        key = lambda df: sorted(tuple(str(float(v)) if isinstance(v, (int, float)) and v == v else str(v) for v in r) for r in df[cols].astype(object).itertuples(index=False))
        assert key(got) == key(want), name


@pytest.mark.parametrize("least", [0.3, 0.5, 0.8, 1.0])
def test_similar_texts_are_found_wherever_they_differ(spark, least):
    rng = np.random.default_rng(4)
    base = [[f"w{k}" for k in rng.integers(0, 60, rng.integers(1, 30))] for _ in range(30)]
    texts = [" ".join(t) for t in base] + [" ".join(["Another", "beginning", *t]) for t in base] + [" ".join(t[: len(t) // 2 + 1]) for t in base] + ["", "", None, " ".join(base[0])]
    sets = [None if t is None else set(t.lower().split(" ")) for t in texts]
    want = {(i, j) for i, x in enumerate(sets) for j, y in enumerate(sets) if i != j and x and y and len(x & y) / len(x | y) >= least}
    cat = Catalog(spark).add("texts", spark.createDataFrame(list(enumerate(texts)), "id int, text string"), ["id"])
    ids = {r[TID]: r.id for r in cat["texts"].collect()}
    got = [(ids[r.ltid], ids[r.rtid]) for r in M.model_pairs(cat, M.jaccard_model(least), ("texts", "text")).collect()]
    assert len(got) == len(set(got)) and set(got) == want and len(want) > 2
