"""Registered queries of collective discovery, of samples step by step, and of experiments whose counts SQL can repeat."""

from __future__ import annotations

from dataclasses import replace
from itertools import combinations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..model import AttrCmp, ConstCmp, ModelCmp, parse_predicate, same
from ..operators import evidence as E
from ..operators import gate as G
from ..operators import lattice as L
from ..operators import pair_models as M
from ..operators import reasoning as R
from ..operators import sampling as S
from ..operators import support as U
from ..sources.catalog import TID, Catalog, catalog, read
from . import collective as K
from . import discover as D
from .brute_sql import MATCHES, mined_sql
from .workloads import BASE, DOC_ATTRS, DOCS, NOISY_ATTRS, ORDER_ATTRS, ORDER_HEADS, ORDER_NOISY, ORDER_WIDE, PAGES, _report, _rows, conf_sql, lattice_sql, lists_sql, query, share_sql

def _found(spark, got: K.Collective):
    return _rows(spark, [(str(r), *got.measured[r]) for r in got.rules], "rule string, supp long, body_supp long")


ALL = D.DiscoveryConfig(sampler=None)

# -------------------------------------------------------------------------------------- one relation, three variables

THREE_ATOMS = (("t0", "order_wide"), ("t1", "order_wide"), ("t2", "order_wide"))
THREE_HEAD = parse_predicate("t1.r_name = t2.r_name")
THREE_SPACE = K.Space({"order_wide": ["o_custkey", "c_nationkey"]})
THREE_PREDS = [AttrCmp(u, a, v, a) for u, v in combinations(("t0", "t1", "t2"), 2) for a in THREE_SPACE.attrs["order_wide"]]
_SIG = f"w AS ({ORDER_WIDE}), s AS (SELECT o_custkey, c_nationkey, r_name, count(*) AS n FROM w GROUP BY ALL)"


@query(mined_sql(_SIG, {"order_wide": "s"}, THREE_ATOMS, THREE_HEAD, THREE_PREDS, 2, 1e-4, 0.9))
def mined_three_vars(spark, sf):
    """All minimal rules with up to three variables of one relation; the workload's rule over shared attributes is one."""
    return _found(spark, K.discover_collective(catalog(spark, sf, "order_wide"), THREE_ATOMS, [THREE_HEAD], THREE_SPACE, ALL, max_len=2))


# -------------------------------------------------------------------------------------- two relations, four variables

FOUR_ATOMS = (("a", "order_wide"), ("b", "order_wide"), ("c", "customer"), ("d", "customer"))
FOUR_HEAD = parse_predicate("a.r_name = b.r_name")
FOUR_SPACE = K.Space({"order_wide": ["o_custkey"], "customer": ["c_custkey", "c_nationkey"]}, links=[(("order_wide", "o_custkey"), ("customer", "c_custkey"))])
FOUR_PREDS = [parse_predicate(x) for x in ("a.o_custkey = b.o_custkey", "c.c_custkey = d.c_custkey", "c.c_nationkey = d.c_nationkey", *(f"{x}.o_custkey = {y}.c_custkey" for x in "ab" for y in "cd"))]
_TWO = f"w AS ({ORDER_WIDE}), s AS (SELECT o_custkey, r_name, count(*) AS n FROM w GROUP BY ALL), k AS (SELECT c_custkey, c_nationkey, 1 AS n FROM customer)"


@query(mined_sql(_TWO, {"order_wide": "s", "customer": "k"}, FOUR_ATOMS, FOUR_HEAD, FOUR_PREDS, 3, 1e-4, 0.9))
def mined_two_relations(spark, sf):
    """All minimal rules with up to four variables over two relations; the introduction's rule is one."""
    return _found(spark, K.discover_collective(catalog(spark, sf, "order_wide", "customer"), FOUR_ATOMS, [FOUR_HEAD], FOUR_SPACE, ALL))


# -------------------------------------------------------------------------------------- inequalities, constants, models

PAIR = (("t", "page_attrs"), ("s", "page_attrs"))
NEQ_HEAD = parse_predicate("t.html_lang <> s.html_lang")
NEQ_SPACE = K.Space({"page_attrs": ["host", "url_lang"]}, ops=("=", "<>"))
NEQ_PREDS = [AttrCmp("t", a, "s", a, op) for a in ("host", "url_lang") for op in ("=", "<>")]


@query(mined_sql(f"p AS ({PAGES}), s AS (SELECT host, url_lang, html_lang, count(*) AS n FROM p GROUP BY ALL)", {"page_attrs": "s"}, PAIR, NEQ_HEAD, NEQ_PREDS, 2, 1e-4, 0.9))
def mined_neq(spark, sf):
    """Rules with unequal attributes in body and head."""
    return _found(spark, K.discover_collective(catalog(spark, sf, "page_attrs"), PAIR, [NEQ_HEAD], NEQ_SPACE, ALL, max_len=2))


CONST_ATOMS = (("t", "chat_turns"),)
CONST_HEADS = [ConstCmp("t", "role", r) for r in ("assistant", "user")]
_CONST_SQL = """
WITH n AS (SELECT count(*) AS a FROM conversations), c AS (SELECT turn, role, count(*) AS n FROM conversations GROUP BY ALL), b AS (SELECT turn, sum(n) AS n FROM c GROUP BY turn)
SELECT 'chat_turns(chat_turns_0) & chat_turns_0.turn = ' || turn || ' -> chat_turns_0.role = ''' || role || '''' AS rule, c.n AS supp, b.n::BIGINT AS body_supp
FROM c JOIN b USING (turn), n WHERE b.n >= 0.1 * a AND role IN ('assistant', 'user') AND c.n >= 0.7 * b.n"""


@query(_CONST_SQL)
def mined_constants(spark, sf):
    """Frequent constants in body and head, about single tuples."""
    space = K.Space({"chat_turns": ["turn"]}, constants=0.1)
    return _found(spark, K.discover_collective(catalog(spark, sf, "chat_turns"), CONST_ATOMS, CONST_HEADS, space, replace(ALL, delta=0.7), max_len=1))


DOC_PAIR = (("t", "docs"), ("s", "docs"))
MODEL = ModelCmp("jaccard@0.5", "t", "text", "s", "text")
MODEL_SPACE = K.Space({"docs": ["pre", "lang", "n_chars"]})
_DOCS = f"{MATCHES}, matches AS (SELECT x, y FROM scored WHERE score >= 0.5), s AS (SELECT doc_id AS tid, substr(text, 1, 40) AS pre, lang, n_chars, 1 AS n FROM documents)"


def _docs(spark, sf) -> tuple[Catalog, dict]:
    d = read(spark, sf, "documents")
    cat = Catalog(spark).add("docs", d.selectExpr("doc_id", "text", "substring(text, 1, 40) AS pre", "lang", "n_chars"), ["doc_id"])
    return cat, {MODEL.model: M.value_pairs(cat, M.jaccard_model(0.5), ("docs", "text")).persist()}


@query(mined_sql(_DOCS, {"docs": "s"}, DOC_PAIR, MODEL, [same(a) for a in MODEL_SPACE.attrs["docs"]], 2, 1e-6, 0.6))
def mined_model_head(spark, sf):
    """Rules that explain a pair model: which equal attributes make the matcher say yes."""
    cat, stores = _docs(spark, sf)
    return _found(spark, K.discover_collective(cat, DOC_PAIR, [MODEL], MODEL_SPACE, replace(ALL, sigma=1e-6, delta=0.6), stores, max_len=2))


@query(mined_sql(_DOCS, {"docs": "s"}, DOC_PAIR, same("lang"), [MODEL, same("n_chars")], 2, 1e-6, 0.9))
def mined_model_body(spark, sf):
    """Rules with a pair model as a precondition: similar texts have one language."""
    cat, stores = _docs(spark, sf)
    space = K.Space({"docs": ["n_chars"]}, models=[(MODEL.model, "docs", "text", "docs", "text")])
    return _found(spark, K.discover_collective(cat, DOC_PAIR, [same("lang")], space, replace(ALL, sigma=1e-6), stores, max_len=2))


# -------------------------------------------------------------------------------------- samples, step by step

_SHARE = share_sql("'42|0|' || tid || '|1'")


@query(
    f"WITH l AS ({lists_sql('orders', ['o_custkey'], 'o_orderkey')}), g AS (SELECT * FROM l WHERE substr(md5('walk|' || tid), 1, 2) = '00'), "
    f"p AS (SELECT *, floor({_SHARE} * (size - 1))::BIGINT + 1 AS i FROM g), w AS (SELECT tid, value, CASE WHEN i >= pos THEN i + 1 ELSE i END AS want FROM p) "
    "SELECT w.tid AS walk, l.tid AS tid FROM w JOIN l ON l.value = w.value AND l.pos = w.want"
)
def walk_one_step(spark, sf):
    """One step of walks from given tuples: each moves to a partner at a hashed position of its group."""
    o = catalog(spark, sf, "orders")["orders"]
    start = o.filter(F.substring(F.md5(F.concat(F.lit("walk|"), F.col(TID).cast("string"))), 1, 2) == "00")
    going = start.select(F.lit(0).alias("round"), F.col(TID).alias("walk"), F.col(TID).alias("tid"))
    return S.advance(going, S.position_lists(o, ["o_custkey"]), 1).select("walk", "tid")


_HOP = "SELECT DISTINCT h.walk, b.doc_id AS tid FROM {h} h JOIN w a ON a.doc_id = h.tid JOIN w b ON b.{k} = a.{k}"
_NEAR = lambda h: " UNION ".join(_HOP.format(h=h, k=k) for k in ("pre", "n_chars"))


@query(
    f"WITH w AS ({DOCS}), s AS (SELECT doc_id AS walk, doc_id AS tid FROM w WHERE substr(md5('hop|' || doc_id), 1, 1) = '0'), one AS ({_NEAR('s')}), two AS ({_NEAR('one')}), "
    "x AS (SELECT walk, tid, 0 AS step FROM s UNION ALL SELECT walk, tid, 1 FROM one UNION ALL SELECT walk, tid, 2 FROM two) SELECT walk, tid, min(step)::INT AS step FROM x GROUP BY ALL"
)
def bfs_two_hops(spark, sf):
    """All tuples within two hops of given ones, with the hop that first reaches them."""
    d = catalog(spark, sf, "doc_attrs")["doc_attrs"]
    start = d.filter(F.substring(F.md5(F.concat(F.lit("hop|"), F.col(TID).cast("string"))), 1, 1) == "0")
    start = start.select(F.lit(0).alias("round"), F.col(TID).alias("walk"), F.col(TID).alias("tid"))
    return S.reach(start, S.position_lists(d, ["pre", "n_chars"]), 2).select("walk", "tid", F.col("step").cast("int").alias("step"))


ROUNDS = D.DiscoveryConfig(ratio=0.3, rounds=2, sampler="uniform")


def _round_sql(r: int) -> str:
    part = f"SELECT * FROM ({ORDER_WIDE}) WHERE substr(md5('{ROUNDS.seed + r}|order_wide|' || o_orderkey), 1, 8) < '{int(ROUNDS.ratio * 0xFFFFFFFF):08x}'"
    return f"SELECT body, head FROM ({lattice_sql(part, ORDER_ATTRS, ORDER_HEADS, ROUNDS.sigma, f'{S.sample_delta(ROUNDS.delta, ROUNDS.eps)!r}::DOUBLE')})"


@query(" UNION ".join(_round_sql(r) for r in range(2)))
def multi_round_union(spark, sf):
    """Rules of two uniform samples, mined in one go and united."""
    df = catalog(spark, sf, "order_wide")["order_wide"].select(TID, *ORDER_ATTRS)
    rows = D.sample_rows(df, "order_wide", ORDER_ATTRS, ROUNDS, 2, None).persist()
    sizes = {r["round"]: r["count"] for r in rows.groupBy("round").count().collect()}
    sigma, delta = D.thresholds(ROUNDS, S.plan_rounds(0.3, 0.9, 100), sizes, 1)
    found = L.mine_supersteps(E.evidence(rows, ORDER_ATTRS, ["round"]).persist(), sorted(sizes), [ORDER_ATTRS.index(h) for h in ORDER_HEADS], range(len(ORDER_ATTRS)), sigma, delta, 2)
    return _rows(spark, sorted({(" & ".join(ORDER_ATTRS[i] for i in L.bits_of(m.body)), ORDER_ATTRS[m.head]) for m in found}), "body string, head string")


# -------------------------------------------------------------------------------------- counts of experiments on all data


def _sweep_sql(label: str, sigma: float, delta: float, attrs=NOISY_ATTRS, heads=("rn", "c_nationkey", "c_mktsegment")) -> str:
    """SQL: minimal rules with bodies of up to two attributes, and how many bodies a levelwise search counts."""
    rules = [(list(b), h) for h in heads for k in (1, 2) for b in combinations([a for a in attrs if a != h], k)]
    return f"""SELECT '{label}' AS setting, (SELECT count(*) FROM ({lattice_sql(ORDER_NOISY, attrs, list(heads), sigma, delta)})) AS rules,
(WITH w AS ({ORDER_NOISY}), c AS ({conf_sql('w', rules)}), n AS (SELECT greatest(1, ceil({sigma} * count(*) * count(*))) AS sigma FROM w),
 m AS (SELECT *, supp >= sigma AND supp >= {delta} * body_supp AS valid, supp >= sigma AS often FROM c, n)
 SELECT count(*) FILTER (NOT contains(body, ' & ') OR (SELECT p.often AND NOT p.valid FROM m p WHERE p.head = m.head AND p.body = split_part(m.body, ' & ', 1)) AND NOT (SELECT q.valid FROM m q WHERE q.head = m.head AND q.body = split_part(m.body, ' & ', 2))) FROM m) AS candidates"""


def _sweep(spark, sf, settings):
    df = catalog(spark, sf, "order_noisy")["order_noisy"]
    rows = []
    for label, sigma, delta in settings:
        got = D.discover(df, "order_noisy", NOISY_ATTRS, ["rn", "c_nationkey", "c_mktsegment"], replace(ALL, rounds=1, sigma=sigma, delta=delta, recover=False))
        rows.append((label, len(got.rules), got.report.work.candidates))
    return _rows(spark, rows, "setting string, rules long, candidates long")


SIGMAS = [(f"sigma={s:g}", s, 0.9) for s in (1e-5, 1e-4, 1e-3, 1e-2, 1e-1)]
DELTAS = [(f"delta={d}", 1e-4, d) for d in (0.8, 0.85, 0.9, 0.95)]


@query(" UNION ALL ".join(_sweep_sql(*x) for x in SIGMAS))
def work_by_sigma(spark, sf):
    """Rules and counted candidates on all data as the support threshold moves."""
    return _sweep(spark, sf, SIGMAS)


@query(" UNION ALL ".join(_sweep_sql(*x) for x in DELTAS))
def work_by_delta(spark, sf):
    """Rules and counted candidates on all data as the confidence threshold moves."""
    return _sweep(spark, sf, DELTAS)


COLLECTIVE_SIGMAS = (1e-5, 1e-2, 0.15)


@query(" UNION ALL ".join(f"SELECT {s!r}::DOUBLE AS sigma, count(*) AS rules FROM ({mined_sql(_TWO, {'order_wide': 's', 'customer': 'k'}, FOUR_ATOMS, FOUR_HEAD, FOUR_PREDS, 3, s, 0.9)})" for s in COLLECTIVE_SIGMAS))
def collective_by_sigma(spark, sf):
    """Collective rules of two relations on all data as the support threshold moves."""
    cat = catalog(spark, sf, "order_wide", "customer")
    found = [(s, K.discover_collective(cat, FOUR_ATOMS, [FOUR_HEAD], FOUR_SPACE, replace(ALL, sigma=s))) for s in COLLECTIVE_SIGMAS]
    return _rows(spark, [(s, len(x.rules)) for s, x in found], "sigma double, rules long")


@query()
def collective_recall_by_rounds(spark, sf):
    """Recall of collective rules of two relations from walk samples as rounds grow, and what mining them takes."""
    cat = catalog(spark, sf, "order_wide", "customer")
    run = lambda cfg: K.discover_collective(cat, FOUR_ATOMS, [FOUR_HEAD], FOUR_SPACE, cfg, max_len=2)
    truth = run(ALL)
    rows = []
    for label, cfg in [("all data", ALL), *((f"k={k}", D.DiscoveryConfig(ratio=0.1, rounds=k)) for k in (1, 2)), ("uniform, k=2", D.DiscoveryConfig(ratio=0.1, rounds=2, sampler="uniform"))]:
        got = run(cfg)
        rows.append((label, len(got.rules), R.precision(got.rules, truth.rules), R.recall(truth.rules, got.rules), got.report.work.candidates, got.report.sampled, got.report.mining_seconds()))
    return _rows(spark, rows, "setting string, rules int, precision double, recall double, candidates long, sampled long, seconds double")


@query()
def delta_on_all_data(spark, sf):
    """The confidence threshold on all data, with the gate and without."""
    settings = [(f"delta={d}, {'gate' if g else 'no gate'}", replace(BASE, sampler=None, rounds=1, delta=d, gate=g, recover=False)) for d in (0.8, 0.9, 0.95) for g in (True, False)]
    return _report(spark, sf, settings, truth=False)


@query()
def gate_pretraining_costs(spark, sf):
    """Labels, counted rewards and seconds of pre-training on each fixture."""
    import time

    rows = []
    for name, attrs, heads in (("order_noisy", NOISY_ATTRS, ["rn"]), ("order_wide", ORDER_ATTRS, ["r_name"]), ("doc_attrs", DOC_ATTRS, ["lang"]), ("page_attrs", ["host", "url_lang", "html_lang"], ["html_lang"])):
        df = S.uniform_sample(catalog(spark, sf, name)[name].select(TID, *attrs), name, 0.2)
        n = df.count()
        env = G.RuleEnv.of([(r["mask"], int(r.n)) for r in E.evidence(df, attrs).collect()], len(attrs), U.threshold(1e-4, n, n), 0.9, 3)
        began = time.perf_counter()
        t = G.pretrain(env, [attrs.index(h) for h in heads], G.SEQUENCES, steps=3)
        rows.append((name, len(attrs), len(t.labels), env.asked, time.perf_counter() - began))
    return _rows(spark, rows, "relation string, attributes int, labels int, rewards int, seconds double")


# -------------------------------------------------------------------------------------- operators around the methods


@query("SELECT c_mktsegment, bit_or(1::BIGINT << c_nationkey) AS nations, bit_count(bit_or(1::BIGINT << c_nationkey))::INT AS n, bit_xor(c_custkey)::BIGINT AS parity FROM customer GROUP BY c_mktsegment")
def bit_aggregates(spark, sf):
    """Sets of small numbers as masks."""
    mask = F.bit_or(F.expr("shiftleft(cast(1 as bigint), cast(c_nationkey as int))"))
    return read(spark, sf, "customer").groupBy("c_mktsegment").agg(mask.alias("nations"), F.bit_count(mask).cast("int").alias("n"), F.bit_xor(F.col("c_custkey").cast("long")).alias("parity"))


@query("SELECT c_custkey, rank() OVER w AS r, dense_rank() OVER w AS d, ntile(4) OVER v AS q FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_mktsegment), v AS (PARTITION BY c_nationkey ORDER BY c_custkey)")
def ranks_and_tiles(spark, sf):
    w, v = Window.partitionBy("c_nationkey").orderBy("c_mktsegment"), Window.partitionBy("c_nationkey").orderBy("c_custkey")
    return read(spark, sf, "customer").select("c_custkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("d"), F.ntile(4).over(v).alias("q"))


@query("SELECT n_name, x.n, x.least FROM nation, LATERAL (SELECT count(*) AS n, min(c_custkey) AS least FROM customer WHERE c_nationkey = n_nationkey) x")
def lateral_counts(spark, sf):
    """A correlated aggregate in a lateral join."""
    for name in ("nation", "customer"):
        read(spark, sf, name).createOrReplaceTempView(f"lateral_{name}")
    return spark.sql("SELECT n_name, x.n, x.least FROM lateral_nation, LATERAL (SELECT count(*) AS n, min(c_custkey) AS least FROM lateral_customer WHERE c_nationkey = n_nationkey) x")


@query("WITH c AS (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL), m AS (SELECT user_id, map_from_entries(list((event_type, n) ORDER BY event_type)) AS m FROM c GROUP BY user_id) SELECT user_id, len(map_keys(m))::INT AS kinds, coalesce(list_sum(map_values(m)), 0)::BIGINT AS n, map_keys(m)[1] AS first FROM m")
def event_maps(spark, sf):
    """Maps of counts: made, listed and read."""
    c = read(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = c.groupBy("user_id").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("event_type", "n")))).alias("m"))
    total = F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, x: a + x)
    return m.select("user_id", F.size(F.map_keys("m")).alias("kinds"), total.alias("n"), F.element_at(F.map_keys("m"), 1).alias("first"))


@query("SELECT 'l_partkey' AS attr, true AS near_distinct, true AS near_median UNION ALL SELECT 'l_suppkey', true, true UNION ALL SELECT 'l_orderkey', true, true")
def approximate_profile(spark, sf):
    """Approximate distinct counts and medians against exact ones: whether they lie within five per cent."""
    df = read(spark, sf, "lineitem")
    out = None
    for a in ("l_partkey", "l_suppkey", "l_orderkey"):
        near = lambda x, y: F.abs(x - y) <= F.greatest(F.lit(1.0), 0.05 * y)
        one = df.agg(near(F.approx_count_distinct(a, 0.01).cast("double"), F.count_distinct(a).cast("double")).alias("near_distinct"), near(F.percentile_approx(a, 0.5, 10_000).cast("double"), F.percentile(a, 0.5)).alias("near_median"))
        one = one.select(F.lit(a).alias("attr"), "near_distinct", "near_median")
        out = one if out is None else out.unionByName(one)
    return out
