"""Registered queries: every method, variant, baseline, measure and workload on the given tables, with SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from itertools import combinations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import sql as X
from ..model import AttrCmp, ConstCmp, ModelCmp, Rule, build_tableaux, cfd, fd, parse_rule, same
from ..operators import apply as A
from ..operators import baselines as B
from ..operators import constants as C
from ..operators import evidence as E
from ..operators import gate as G
from ..operators import lattice as L
from ..operators import pair_models as M
from ..operators import reasoning as R
from ..operators import sampling as S
from ..operators import support as U
from ..sources.catalog import TID, catalog, read
from ..streaming import events as V
from . import discover as D
from .brute_sql import MATCHES, measure_sql

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

ORDER_ATTRS = ["o_custkey", "o_orderstatus", "o_orderpriority", "c_nationkey", "c_mktsegment", "r_name", "order_year"]
ORDER_HEADS = ["r_name", "c_nationkey", "c_mktsegment"]
DOC_ATTRS = ["text_hash", "pre", "w1", "lang", "source", "n_chars"]
NOISY_ATTRS = ["o_custkey", "o_orderstatus", "o_orderpriority", "c_nationkey", "c_mktsegment", "rn", "order_year"]

ORDER_WIDE = "SELECT o.*, c_nationkey, c_mktsegment, n_name, r_name, year(o_orderdate)::INT AS order_year FROM orders o JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
ORDER_NOISY = f"SELECT *, CASE WHEN substr(md5('noise|7|' || o_orderkey), 1, 8) < '0ccccccc' THEN 'REGION_X' ELSE r_name END AS rn FROM ({ORDER_WIDE})"
DOCS = "SELECT d.doc_id, md5(text) AS text_hash, substr(text, 1, 40) AS pre, split_part(text, ' ', 1) AS w1, lang, source, n_chars, quality, toxic FROM documents d LEFT JOIN labels l USING (doc_id)"
PAGES = "SELECT page_id, regexp_extract(url, '^https?://([^/]+)/', 1) AS host, regexp_extract(url, '^https?://[^/]+/([a-z]{2})/', 1) AS url_lang, regexp_extract(html, '<html lang=\"([a-z]+)\"', 1) AS html_lang FROM pages"


def query(sql: str | None = None):
    def keep(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return keep


def longs(df: DataFrame) -> DataFrame:
    """Counts as longs and confidences with six digits, for comparison."""
    return df.select(*[F.col(c).cast("long").alias(c) if t.startswith("decimal") else F.round(c, 6).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes])


def _pairs(rel: str, attrs: list[str]) -> str:
    """SQL: ordered pairs of a relation that agree on attributes."""
    keys, some = ", ".join(attrs), " AND ".join(f"{a} IS NOT NULL" for a in attrs)
    return f"(SELECT coalesce(sum(n * (n - 1)), 0)::BIGINT FROM (SELECT count(*) AS n FROM {rel} WHERE {some} GROUP BY {keys}))"


def _rows(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


# -------------------------------------------------------------------------------------- predicates and support


@query(
    f"WITH w AS ({ORDER_WIDE}) "
    + " UNION ALL ".join(f"SELECT '{a}' AS attr, {a}::VARCHAR AS value, count(*)::INT AS size FROM w WHERE {a} IS NOT NULL GROUP BY {a} HAVING count(*) > 1" for a in ORDER_ATTRS)
)
def pli_group_sizes(spark, sf):
    """Position lists: groups of tuples that agree on a value."""
    return S.position_lists(catalog(spark, sf, "order_wide")["order_wide"], ORDER_ATTRS).filter("pos = 1").select("attr", "value", "size")


@query(
    f"WITH w AS ({ORDER_WIDE}) "
    + " UNION ALL ".join(f"SELECT '{a}' AS attr, {a}::VARCHAR AS value, count(*) AS n FROM w WHERE {a} IS NOT NULL GROUP BY {a} HAVING count(*) >= 0.2 * (SELECT count(*) FROM w)" for a in ORDER_ATTRS)
)
def frequent_constants(spark, sf):
    return C.frequent_constants(catalog(spark, sf, "order_wide")["order_wide"], ORDER_ATTRS)


@query(f"WITH w AS ({DOCS}) " + " UNION ALL ".join(f"SELECT '{a}' AS attr FROM w HAVING {_pairs('w', [a])} >= 1" for a in DOC_ATTRS))
def predicate_space(spark, sf):
    space = D.predicate_space(catalog(spark, sf, "doc_attrs")["doc_attrs"], DOC_ATTRS)
    return _rows(spark, [(a,) for a in space], "attr string")


@query(f"WITH w AS ({ORDER_WIDE}) " + " UNION ALL ".join(f"SELECT '{a}' AS attr, {_pairs('w', [a])} AS supp" for a in ORDER_ATTRS))
def support_single_predicate(spark, sf):
    df = catalog(spark, sf, "order_wide")["order_wide"]
    out = None
    for a in ORDER_ATTRS:
        one = U.group_square(df, [a]).select(F.lit(a).alias("attr"), "supp")
        out = one if out is None else out.unionByName(one)
    return longs(out)


def _measure(spark, sf, rules: list[str], *names: str, mode: str = "ordered", stores=None) -> DataFrame:
    cat = catalog(spark, sf, *names)
    plan = U.SupportPlanner(cat, stores, mode)
    out = None
    for text in rules:
        one = plan.measure(parse_rule(text)).withColumn("rule", F.lit(text))
        out = one if out is None else out.unionByName(one)
    return longs(out)


DOC_RULES = {" & ".join(b) + " -> " + h: (b, h) for b, h in ((["text_hash"], "lang"), (["pre"], "lang"), (["w1"], "lang"), (["n_chars"], "lang"), (["w1", "source"], "lang"))}


def _text(rel: str, body: list[str], head: str) -> str:
    return f"{rel}(t) & {rel}(s) & " + " & ".join(f"t.{a} = s.{a}" for a in body) + f" -> t.{head} = s.{head}"


@query(
    f"WITH w AS ({DOCS}) "
    + " UNION ALL ".join(
        f"SELECT '{_text('doc_attrs', b, h)}' AS rule, count(*) FILTER (a.{h} = b.{h}) AS supp, count(*) AS body_supp, round(count(*) FILTER (a.{h} = b.{h}) / count(*), 6) AS conf FROM w a JOIN w b ON {' AND '.join(f'a.{x} = b.{x}' for x in b)} AND a.doc_id <> b.doc_id"
        for b, h in DOC_RULES.values()
    )
)
def support_pair_equality(spark, sf):
    return _measure(spark, sf, [_text("doc_attrs", b, h) for b, h in DOC_RULES.values()], "doc_attrs")


@query("SELECT count(*) AS supp FROM customer JOIN supplier ON c_nationkey = s_nationkey")
def support_pair_cross_attr(spark, sf):
    rule = parse_rule("customer(t) & supplier(s) -> t.c_nationkey = s.s_nationkey")
    return longs(U.SupportPlanner(catalog(spark, sf, "customer", "supplier")).count(rule, {rule.head}))


NEQ = "page_attrs(t) & page_attrs(s) & t.url_lang <> s.url_lang -> t.html_lang <> s.html_lang"


@query(f"WITH w AS ({PAGES}) SELECT '{NEQ}' AS rule, count(*) FILTER (a.html_lang <> b.html_lang) AS supp, count(*) AS body_supp, round(count(*) FILTER (a.html_lang <> b.html_lang) / count(*), 6) AS conf FROM w a JOIN w b ON a.url_lang <> b.url_lang")
def support_neq(spark, sf):
    """Inequalities by complement (the workload's rule on unequal attributes)."""
    return _measure(spark, sf, [NEQ], "page_attrs")


UNARY = {
    "chat_turns": [("turn", 1, "role", "assistant"), ("turn", 0, "role", "user"), ("turn", 2, "role", "user")],
    "doc_labelled": [("quality", 1, "toxic", 0), ("toxic", 0, "quality", 1)],
}


def _lit(v) -> str:
    return f"'{v}'" if isinstance(v, str) else str(v)


@query(
    " UNION ALL ".join(
        f"SELECT '{rel}(t) & t.{a} = {_lit(v)} -> t.{h} = {_lit(w).replace(chr(39), chr(39) * 2)}' AS rule, count(*) FILTER ({h} = {_lit(w)}) AS supp, count(*) AS body_supp, round(count(*) FILTER ({h} = {_lit(w)}) / count(*), 6) AS conf FROM {'conversations' if rel == 'chat_turns' else 'labels SEMI JOIN documents USING (doc_id)'} WHERE {a} = {_lit(v)}"
        for rel, rs in UNARY.items()
        for a, v, h, w in rs
    )
)
def support_const_unary(spark, sf):
    return _measure(spark, sf, [f"{rel}(t) & t.{a} = {_lit(v)} -> t.{h} = {_lit(w)}" for rel, rs in UNARY.items() for a, v, h, w in rs], *UNARY)


THREE = "order_wide(t0) & order_wide(t1) & order_wide(t2) & t0.o_custkey = t1.o_custkey & t0.c_nationkey = t2.c_nationkey -> t1.r_name = t2.r_name"
FOUR = "order_wide(a) & order_wide(b) & customer(c) & customer(d) & a.o_custkey = c.c_custkey & b.o_custkey = d.c_custkey & c.c_nationkey = d.c_nationkey -> a.r_name = b.r_name"


def _brute(text: str, ctes: str, sigs: dict[str, str]) -> str:
    """SQL of a rule's counts over all valuations."""
    r = parse_rule(text)
    return f"WITH w AS ({ORDER_WIDE}), {ctes} SELECT '{text}' AS rule, supp::BIGINT AS supp, body_supp::BIGINT AS body_supp, round(supp / body_supp, 6) AS conf FROM ({measure_sql(r.relation, sigs, r.body, r.head)})"


@query(_brute(THREE, "s AS (SELECT o_custkey, c_nationkey, r_name, count(*) AS n FROM w GROUP BY ALL)", {"order_wide": "s"}))
def support_three_vars(spark, sf):
    """Distinct head pairs of a rule with a third variable."""
    return _measure(spark, sf, [THREE], "order_wide")


@query(_brute(FOUR, "s AS (SELECT o_custkey, r_name, count(*) AS n FROM w GROUP BY ALL), k AS (SELECT c_custkey, c_nationkey, 1 AS n FROM customer)", {"order_wide": "s", "customer": "k"}))
def support_four_vars(spark, sf):
    """Distinct head pairs of a rule over two relations and four variables."""
    return _measure(spark, sf, [FOUR], "order_wide", "customer")


@query("WITH v AS (SELECT DISTINCT p_name AS a FROM part), m AS (SELECT x.a, y.a AS b FROM v x JOIN v y ON levenshtein(x.a, y.a) <= 1) SELECT count(*) AS supp FROM m JOIN part p ON p.p_name = m.a JOIN part q ON q.p_name = m.b WHERE p.p_partkey <> q.p_partkey AND p.p_brand = q.p_brand")
def support_model_edit_distance(spark, sf):
    cat = catalog(spark, sf, "part")
    store = M.value_pairs(cat, M.edit_model(1), ("part", "p_name")).persist()
    rule = Rule((("t", "part"), ("s", "part")), frozenset({ModelCmp("edit@1", "t", "p_name", "s", "p_name"), same("p_brand")}), same("p_type"))
    return longs(U.SupportPlanner(cat, {"edit@1": store}).count(rule, rule.body))


@query(f"WITH {MATCHES} SELECT count(*) AS body_supp, count(*) FILTER (a.lang = b.lang) AS supp FROM scored JOIN documents a ON a.doc_id = x JOIN documents b ON b.doc_id = y WHERE score >= 0.5")
def support_model_jaccard(spark, sf):
    """Similar texts have the same language."""
    cat = catalog(spark, sf, "documents")
    store = M.value_pairs(cat, M.jaccard_model(0.5), ("documents", "text")).persist()
    rule = Rule((("t", "documents"), ("s", "documents")), frozenset({ModelCmp("jaccard@0.5", "t", "text", "s", "text")}), same("lang"))
    got = U.SupportPlanner(cat, {"jaccard@0.5": store}).measure(rule)
    return longs(got.select("body_supp", "supp"))


@query("WITH v AS (SELECT vec_id, label, list_transform(embedding, lambda x: x::DOUBLE) AS e FROM embeddings) SELECT count(*) AS supp FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id WHERE list_dot_product(a.e, b.e) / (sqrt(list_dot_product(a.e, a.e)) * sqrt(list_dot_product(b.e, b.e))) >= 0.4")
def support_model_cosine(spark, sf):
    return M.count_vector_pairs(read(spark, sf, "embeddings"), 0.4)


# -------------------------------------------------------------------------------------- confidence, minimality, covers

CONF_ATTRS = ["o_custkey", "c_nationkey", "c_mktsegment", "r_name"]
CONF_RULES = [([a], h) for a in CONF_ATTRS for h in CONF_ATTRS if a != h]


def conf_sql(rel: str, rules: list[tuple[list[str], str]]) -> str:
    one = "SELECT '{b}' AS body, '{h}' AS head, {n} AS body_supp, {s} AS supp"
    return " UNION ALL ".join(one.format(b=" & ".join(b), h=h, n=_pairs(rel, b), s=_pairs(rel, [*b, h])) for b, h in rules)


@query(f"WITH w AS ({ORDER_WIDE}), c AS ({conf_sql('w', CONF_RULES)}) SELECT *, round(supp / nullif(body_supp, 0), 6) AS conf FROM c")
def confidence_pairs(spark, sf):
    return longs(U.confidences(catalog(spark, sf, "order_wide")["order_wide"], CONF_RULES))


MASK_RULES = [(list(b), h) for h in ORDER_HEADS for k in (1, 2) for b in combinations([a for a in ORDER_ATTRS if a != h], k)]
#: (body, head) as texts, and as the number of the head and the mask of the body.
_AS_MASKS = [(" & ".join(b), h, ORDER_ATTRS.index(h), sum(1 << ORDER_ATTRS.index(a) for a in b)) for b, h in MASK_RULES]


@query(f"WITH w AS ({ORDER_WIDE}), c AS ({conf_sql('w', MASK_RULES)}), m(body, head, h, mask) AS (VALUES " + ", ".join(f"('{b}', '{h}', {i}, {m})" for b, h, i, m in _AS_MASKS) + "), r AS (SELECT h AS head, mask AS body FROM c JOIN m USING (body, head) WHERE body_supp > 0 AND supp >= 0.9 * body_supp) SELECT head::INT AS head, body::BIGINT AS body FROM r WHERE NOT EXISTS (SELECT 1 FROM r x WHERE x.head = r.head AND x.body & r.body = x.body AND x.body <> r.body)")
def minimal_rules(spark, sf):
    """Of all rules of the orders that hold for nine pairs of ten those of which no part holds."""
    held = U.confidences(catalog(spark, sf, "order_wide")["order_wide"], MASK_RULES).filter("conf >= 0.9").select("body", "head")
    masks = _rows(spark, _AS_MASKS, "body string, head string, h int, mask long")
    return R.minimal_masks(held.join(F.broadcast(masks), ["body", "head"]).select(F.col("h").alias("head"), F.col("mask").alias("body")))


CHAIN = [fd("order_wide", b, h) for b, h in ((["o_custkey"], "c_nationkey"), (["c_nationkey"], "r_name"), (["o_custkey"], "r_name"), (["o_custkey"], "c_mktsegment"), (["o_custkey", "o_orderstatus"], "r_name"))]


_CHAIN_RULES = [(sorted(p.la for p in r.body), r.head.la) for r in CHAIN]
#: Of the rules that hold on all pairs: the third follows from the first two, and the last one from the third or from those.
_CHAIN_SQL = (
    f"WITH w AS ({ORDER_WIDE}), v AS (" + " UNION ALL ".join(f"SELECT {i} AS n, '{r}' AS rule, {_pairs('w', b)} AS b, {_pairs('w', [*b, h])} AS s" for i, (r, (b, h)) in enumerate(zip(CHAIN, _CHAIN_RULES))) + "), "
    "held AS (SELECT n, rule FROM v WHERE b > 0 AND b = s), two AS (SELECT count(*) = 2 AS both_ FROM held WHERE n IN (0, 1)) "
    "SELECT rule FROM held, two WHERE n IN (0, 1, 3) OR n = 2 AND NOT both_ OR n = 4 AND NOT both_ AND NOT EXISTS (SELECT 1 FROM held WHERE n = 2)"
)


def _chain(spark, sf) -> list[Rule]:
    """The rules of the chain that hold for all pairs of the orders."""
    got = U.confidences(catalog(spark, sf, "order_wide")["order_wide"], _CHAIN_RULES).filter("supp = body_supp AND body_supp > 0").collect()
    return [fd("order_wide", r.body.split(" & "), r["head"]) for r in got]


@query(_CHAIN_SQL)
def cover_rules(spark, sf):
    """The cover of the rules of a chain that hold: what follows from the others is gone."""
    return _rows(spark, [(str(r),) for r in R.cover(_chain(spark, sf))], "rule string")


@query(_CHAIN_SQL)
def parallel_cover(spark, sf):
    return _rows(spark, [(str(r),) for r in R.cover_parallel(spark, _chain(spark, sf))], "rule string")


# -------------------------------------------------------------------------------------- mining


def lattice_sql(src: str, attrs: list[str], heads: list[str], ratio: float, delta: float) -> str:
    rules = [(list(b), h) for h in heads for k in (1, 2) for b in combinations([a for a in attrs if a != h], k)]
    return f"""WITH w AS ({src}), c AS ({conf_sql('w', rules)}), n AS (SELECT greatest(1, ceil({ratio} * count(*) * count(*))) AS sigma FROM w),
v AS (SELECT c.* FROM c, n WHERE supp >= sigma AND supp >= {delta} * body_supp)
SELECT body, head, supp, body_supp FROM v WHERE NOT EXISTS (SELECT 1 FROM v x WHERE x.head = v.head AND x.body <> v.body AND len(list_intersect(string_split(x.body, ' & '), string_split(v.body, ' & '))) = len(string_split(x.body, ' & ')))"""


def _as_rows(spark, found: list[L.Mined], attrs: list[str]) -> DataFrame:
    return _rows(spark, [(" & ".join(attrs[i] for i in L.bits_of(m.body)), attrs[m.head], m.supp, m.body_supp) for m in found], "body string, head string, supp long, body_supp long")


def _mine_all(spark, sf, name: str, attrs: list[str], heads: list[str], delta: float, **kw) -> list[L.Mined]:
    df = catalog(spark, sf, name)[name].select(TID, *attrs).withColumn("round", F.lit(0))
    n = df.count()
    masks = E.evidence(df, attrs, ["round"]).persist()
    return L.mine_supersteps(masks, [0], [attrs.index(h) for h in heads], range(len(attrs)), U.threshold(1e-4, n, n), delta, 2, **kw)


@query(lattice_sql(ORDER_WIDE, ORDER_ATTRS, ORDER_HEADS, 1e-4, 0.9))
def levelwise_rules_orders(spark, sf):
    """Superstep mining over the evidence of all tuples."""
    return _as_rows(spark, _mine_all(spark, sf, "order_wide", ORDER_ATTRS, ORDER_HEADS, 0.9), ORDER_ATTRS)


@query(lattice_sql(ORDER_NOISY, NOISY_ATTRS, ["rn"], 1e-4, 0.9))
def levelwise_rules_noisy(spark, sf):
    """Rules that hold for nine pairs of ten under noise."""
    return _as_rows(spark, _mine_all(spark, sf, "order_noisy", NOISY_ATTRS, ["rn"], 0.9), NOISY_ATTRS)


@query(lattice_sql(DOCS, DOC_ATTRS, ["lang", "source"], 1e-4, 0.9))
def levelwise_rules_documents(spark, sf):
    return _as_rows(spark, _mine_all(spark, sf, "doc_attrs", DOC_ATTRS, ["lang", "source"], 0.9), DOC_ATTRS)


@query(lattice_sql(ORDER_WIDE, ORDER_ATTRS, ORDER_HEADS, 1e-4, 0.9))
def levelwise_local(spark, sf):
    """The sequential miner over collected evidence."""
    df = catalog(spark, sf, "order_wide")["order_wide"].select(TID, *ORDER_ATTRS)
    n = df.count()
    rows = [(r["mask"], int(r.n)) for r in E.evidence(df, ORDER_ATTRS).collect()]
    return _as_rows(spark, L.mine_local(rows, [ORDER_ATTRS.index(h) for h in ORDER_HEADS], range(len(ORDER_ATTRS)), U.threshold(1e-4, n, n), 0.9, 2), ORDER_ATTRS)


@query(lattice_sql(ORDER_WIDE, CONF_ATTRS, ["r_name"], 1e-4, 0.9))
def levelwise_by_groups(spark, sf):
    """Mining by group counts alone, for relations too large for evidence."""
    df = catalog(spark, sf, "order_wide")["order_wide"]
    n = df.count()
    found = L.mine_by_groups(df, ["r_name"], CONF_ATTRS, U.threshold(1e-4, n, n), 0.9)
    return _rows(spark, [(" & ".join(b), h, s, n_) for b, h, s, n_ in found], "body string, head string, supp long, body_supp long")


_MASK_SQL = f"WITH w AS ({DOCS}), p AS (SELECT " + " + ".join(f"coalesce((a.{x} = b.{x})::INT, 0) * {1 << i}" for i, x in enumerate(DOC_ATTRS)) + " AS mask FROM w a JOIN w b ON a.doc_id <> b.doc_id)"


@query(f"{_MASK_SQL} SELECT mask::BIGINT AS mask, count(*) AS n FROM p GROUP BY mask")
def evidence_masks(spark, sf):
    """Evidence without a cross join."""
    return longs(E.evidence(catalog(spark, sf, "doc_attrs")["doc_attrs"], DOC_ATTRS))


_m = len(DOC_ATTRS)
_SETS = [c for k in (1, 2, 3) for c in combinations(range(2 * _m), k) if not any(i + _m in c for i in c)]
_EV = " + ".join(f"(CASE WHEN mask & {1 << i} > 0 THEN {1 << i} ELSE {1 << (i + _m)} END)" for i in range(_m))


@query(f"{_MASK_SQL}, e AS (SELECT DISTINCT {_EV} AS ev FROM p), c(cons) AS (VALUES " + ", ".join(f"({sum(1 << i for i in c)})" for c in _SETS) + "), ok AS (SELECT cons FROM c WHERE NOT EXISTS (SELECT 1 FROM e WHERE e.ev & cons = cons)) SELECT cons::BIGINT AS constraint_mask FROM ok WHERE NOT EXISTS (SELECT 1 FROM ok x WHERE x.cons <> ok.cons AND x.cons & ok.cons = x.cons)")
def dc_minimal(spark, sf):
    """Baseline: minimal denial constraints from the evidence of all pairs."""
    return _rows(spark, [(c,) for c in B.mine_dc_evidence(catalog(spark, sf, "doc_attrs")["doc_attrs"], DOC_ATTRS, most_rows=50_000)], "constraint_mask long")


@query(lattice_sql(DOCS, DOC_ATTRS, ["lang"], 1e-4, 0.9))
def evidence_rule_miner(spark, sf):
    """Baseline: rules from the evidence of all pairs."""
    df = catalog(spark, sf, "doc_attrs")["doc_attrs"]
    n = df.count()
    found = B.mine_rules_evidence(df, DOC_ATTRS, ["lang"], (), U.threshold(1e-4, n, n), 0.9, 2, most_rows=50_000)
    return _rows(spark, [(" & ".join(b), h, s, n_) for b, h, s, n_ in found], "body string, head string, supp long, body_supp long")


@query(f"WITH w AS ({ORDER_WIDE}) SELECT {_pairs('w', ['o_orderstatus'])} AS body_supp, {_pairs('w', ['o_orderstatus', 'r_name'])} AS supp")
def heavy_unit_grid(spark, sf):
    """One unit too heavy for a worker, counted as a grid of blocks."""
    df = catalog(spark, sf, "order_wide")["order_wide"]
    return longs(L.split_heavy_unit(df.select("o_orderkey", "o_orderstatus", "r_name"), "o_orderstatus", "r_name", 4))


@query(f"WITH w AS ({DOCS}) SELECT doc_id AS tid FROM w WHERE " + " OR ".join(f"{a} IN (SELECT {a} FROM w GROUP BY {a} HAVING count(*) > 1)" for a in ("text_hash", "pre", "n_chars")))
def restrict_tuples(spark, sf):
    """Only tuples that satisfy a predicate with another one are fetched."""
    return D.restrict(catalog(spark, sf, "doc_attrs")["doc_attrs"], ["text_hash", "pre", "n_chars"]).select(F.col(TID).alias("tid"))


@query(f"WITH w AS ({ORDER_NOISY}), r AS ({conf_sql('w', [(['o_custkey'], 'rn'), (['c_nationkey'], 'rn'), (['o_orderstatus'], 'rn'), (['c_nationkey', 'o_orderpriority'], 'rn'), (['c_mktsegment'], 'rn')])}) SELECT body, head, body_supp, supp FROM r")
def validate_rules(spark, sf):
    """Rules of a sample counted on all data, one job."""
    df = catalog(spark, sf, "order_noisy")["order_noisy"]
    got = D.validate(df, [(("o_custkey",), "rn"), (("c_nationkey",), "rn"), (("o_orderstatus",), "rn"), (("c_nationkey", "o_orderpriority"), "rn"), (("c_mktsegment",), "rn")])
    return _rows(spark, [(" & ".join(b), h, n, s) for b, h, n, s in got], "body string, head string, body_supp long, supp long")


@query(f"WITH w AS ({ORDER_WIDE}) SELECT {_pairs('w', ['o_orderpriority'])} AS bound")
def support_bound(spark, sf):
    """A rule's support is at most that of its rarest predicate."""
    cat = catalog(spark, sf, "order_wide")
    rule = parse_rule("order_wide(t) & order_wide(s) & t.o_orderstatus = s.o_orderstatus -> t.o_orderpriority = s.o_orderpriority")
    return longs(U.upper_bound(cat, rule, U.SupportPlanner(cat)))


# -------------------------------------------------------------------------------------- sampling


@query("SELECT c_custkey, c_nationkey FROM customer WHERE substr(md5('1|customer|' || c_custkey), 1, 8) < '19999999'")
def uniform_sample_md5(spark, sf):
    return S.uniform_sample(catalog(spark, sf, "customer")["customer"], "customer", 0.1, 1).select("c_custkey", "c_nationkey")


@query(f"WITH w AS (SELECT * FROM ({ORDER_WIDE}) WHERE substr(md5('1|order_wide|' || o_orderkey), 1, 8) < '19999999') SELECT 'c_nationkey' AS attr, {_pairs('w', ['c_nationkey'])} AS supp UNION ALL SELECT 'o_custkey', {_pairs('w', ['o_custkey'])}")
def sample_supports(spark, sf):
    df = S.uniform_sample(catalog(spark, sf, "order_wide")["order_wide"], "order_wide", 0.1, 1)
    parts = [U.group_square(df, [a]).select(F.lit(a).alias("attr"), "supp") for a in ("c_nationkey", "o_custkey")]
    return longs(parts[0].unionByName(parts[1]))


@query()
def walk_sample(spark, sf):
    return S.walk_sample(catalog(spark, sf, "order_wide")["order_wide"], ORDER_ATTRS, 0.1, rounds=2)


@query()
def walk_sample_uniform_neighbours(spark, sf):
    return S.walk_sample(catalog(spark, sf, "doc_attrs")["doc_attrs"], ["text_hash", "pre", "w1"], 0.1, choice="uniform")


@query()
def walk_sample_any_edges(spark, sf):
    """The conventional walk that ignores predicates."""
    return S.walk_sample(catalog(spark, sf, "doc_attrs")["doc_attrs"], ["text_hash", "pre"], 0.1, edges="any")


@query()
def bfs_sample(spark, sf):
    return S.bfs_sample(catalog(spark, sf, "order_wide")["order_wide"], ["o_custkey"], 0.1, rounds=2)


@query("WITH s AS (SELECT c_custkey FROM customer WHERE substr(md5('start|' || c_custkey), 1, 2) = '00'), w AS (SELECT DISTINCT n.o_orderkey FROM s JOIN orders o ON o.o_custkey = s.c_custkey JOIN orders n ON n.o_custkey = o.o_custkey) SELECT o_orderkey AS tid FROM w")
def bfs_one_hop(spark, sf):
    """The one-hop neighbourhood of given tuples over position lists."""
    o = catalog(spark, sf, "orders")["orders"]
    lists = S.position_lists(o, ["o_custkey"])
    c = read(spark, sf, "customer").filter("substr(md5(concat('start|', c_custkey)), 1, 2) = '00'")
    start = o.join(c, o.o_custkey == c.c_custkey, "left_semi").select(F.col(TID).alias("tid"))
    near = start.join(lists, "tid").select("attr", "value").distinct().join(lists, ["attr", "value"]).select("tid")
    return near.unionByName(start).distinct()


PLANS = ((0.1, 0.9, 1), (0.1, 0.95, 1), (0.2, 0.9, 1), (0.4, 0.9, 1), (0.1, 0.9, 10))


@query(
    "WITH g AS (SELECT greatest(1, max(n * (n - 1))) AS least FROM (SELECT count(*) AS n FROM orders GROUP BY o_custkey)), p(r, beta, times) AS (VALUES " + ", ".join(f"({r}::DOUBLE, {b}::DOUBLE, {t})" for r, b, t in PLANS) + "), "
    "x AS (SELECT r, beta, least * times AS sigma, least * times * r * r AS area, least * times * r * r * pow(beta, 5) AS mean FROM p, g), l AS (SELECT *, ceil(round(mean + 1, 9)) AS low FROM x), "
    "s AS (SELECT *, exp(-pow(beta, -4) * (low - mean) * (low - mean) / (3 * area)) AS success FROM l), "
    "k AS (SELECT *, CASE WHEN success >= 1 THEN 1 WHEN success > 0 THEN ceil(round(ln(0.1) / ln(1 - success), 9)) ELSE 9 END AS k FROM s) "
    "SELECT r, beta, sigma::BIGINT AS sigma, least(greatest(k, 1), 8)::INT AS k, low::BIGINT AS sigma_s, round(0.9 * 0.975 / 1.025, 6)::DOUBLE AS delta_s FROM k"
)
def planner_example(spark, sf):
    """Rounds and thresholds where the least support is the pairs of the customer with most orders, or ten times that."""
    n = read(spark, sf, "orders").groupBy("o_custkey").agg(F.count("*").alias("n")).agg(F.max(F.col("n") * (F.col("n") - 1)).alias("n")).first().n
    rows = []
    for r, beta, times in PLANS:
        sigma = max(1, n or 0) * times
        p = S.plan_rounds(r, beta, sigma, 0.1, 0.2, 0.9)
        rows.append((r, beta, sigma, p.k, p.sigma, round(p.delta, 6)))
    return _rows(spark, rows, "r double, beta double, sigma long, k int, sigma_s long, delta_s double")


@query("WITH g AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey), t AS (SELECT n - 1 AS contrib, n FROM g WHERE n > 1) SELECT contrib, sum(n)::BIGINT AS tuples FROM t GROUP BY contrib")
def power_law_histogram(spark, sf):
    """How many tuples take part in how many pairs."""
    lists = S.position_lists(catalog(spark, sf, "orders")["orders"], ["o_custkey"])
    return lists.groupBy((F.col("size") - 1).cast("long").alias("contrib")).agg(F.count("*").alias("tuples"))


@query("WITH g AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey), t AS (SELECT n - 1 AS c, sum(n) AS k FROM g WHERE n > 1 GROUP BY n - 1), f AS (SELECT -regr_slope(ln(k), ln(c)) AS e, min(c) AS lo, max(c) AS hi FROM t) SELECT round(e, 6) AS exponent, lo AS least, hi AS most, round(pow(hi / lo, -e), 6) AS beta FROM f")
def power_law_fit(spark, sf):
    rows = [(r.contrib, r.tuples) for r in power_law_histogram(spark, sf).collect()]
    e, lo, hi, beta = S.estimate_power_law(rows)
    return _rows(spark, [(round(e, 6), lo, hi, round(beta, 6))], "exponent double, least long, most long, beta double")


#: A number in [0, 1) from the first 13 hex digits of an md5, digit by digit.
def share_sql(text: str) -> str:
    return "(" + " + ".join(f"(instr('0123456789abcdef', substr(md5({text}), {i + 1}, 1)) - 1)::DOUBLE * {16 ** (12 - i)}" for i in range(13)) + f") / {16**13}.0"


def lists_sql(source: str, attrs: list[str], tid: str) -> str:
    """Position lists: tuples of a value numbered by their ids."""
    one = "SELECT '{a}' AS attr, {a}::VARCHAR AS value, {t} AS tid, row_number() OVER (PARTITION BY {a} ORDER BY {t}) AS pos, count(*) OVER (PARTITION BY {a}) AS size FROM {s} WHERE {a} IS NOT NULL"
    return "SELECT * FROM (" + " UNION ALL ".join(one.format(a=a, t=tid, s=source) for a in attrs) + ") WHERE size > 1"


@query(f"WITH w AS ({DOCS}), l AS ({lists_sql('w', ['w1'], 'doc_id')}), d AS (SELECT *, unnest(range(1, ceil(size * 0.1)::BIGINT + 1)) AS draw FROM l), p AS (SELECT *, floor({share_sql("'1|' || tid || '|' || draw")} * size)::BIGINT + 1 AS want FROM d) SELECT DISTINCT p.tid AS ltid, l.tid AS rtid FROM p JOIN l ON l.value = p.value AND l.pos = p.want WHERE p.tid <> l.tid")
def focused_pair_sample(spark, sf):
    return S.focused_pairs(catalog(spark, sf, "doc_attrs")["doc_attrs"], "w1", 0.1)


@query(f"SELECT doc_id, lang FROM documents WHERE {share_sql("'1|stratum|' || doc_id")} < CASE lang WHEN 'en' THEN 0.1 WHEN 'fr' THEN 0.2 WHEN 'de' THEN 0.2 WHEN 'es' THEN 0.3 ELSE 0 END")
def stratified_sample(spark, sf):
    return S.stratified_sample(catalog(spark, sf, "documents")["documents"].select(TID, "doc_id", "lang"), "lang", {"en": 0.1, "fr": 0.2, "de": 0.2, "es": 0.3}).select("doc_id", "lang")


@query()
def progressive_sample(spark, sf):
    cat = catalog(spark, sf, "order_wide")

    def mine(df):
        got = U.confidences(df, CONF_RULES).filter("conf >= 0.9").select("body", "head").collect()
        return sorted((r.body, r["head"]) for r in got)

    ratio, rules = S.progressive_sample(cat, "order_wide", mine)
    return _rows(spark, [(ratio, b, h) for b, h in rules], "ratio double, body string, head string")


@query("WITH n AS (SELECT count(*) AS n FROM orders), s AS (SELECT 'chernoff' AS method, ln(2 * 20 / 0.05) / (2 * 0.02 * 0.02) AS need UNION ALL SELECT 'chebyshev', 20 * 0.25 / (0.05 * 0.02 * 0.02) UNION ALL SELECT 'clt', pow(3.0233414397391, 2) * 0.25 / (0.02 * 0.02)) SELECT method, least(n, ceil(need))::BIGINT AS size FROM s, n")
def uniform_sample_sizes(spark, sf):
    """Sizes for a given error by three bounds."""
    n = read(spark, sf, "orders").count()
    return _rows(spark, [(m, S.uniform_size(n, 0.02, 0.05, m, 20)) for m in ("chernoff", "chebyshev", "clt")], "method string, size long")


# -------------------------------------------------------------------------------------- constants


@query("WITH n AS (SELECT count(*) AS a FROM conversations), i AS (SELECT 'turn=' || turn AS items, 1 AS size, count(*) AS n FROM conversations GROUP BY turn UNION ALL SELECT 'role=' || role, 1, count(*) FROM conversations GROUP BY role UNION ALL SELECT 'turn=' || turn || ' & role=' || role, 2, count(*) FROM conversations c GROUP BY turn, role HAVING count(*) < (SELECT count(*) FROM conversations x WHERE x.turn = c.turn) AND count(*) < (SELECT count(*) FROM conversations x WHERE x.role = c.role)) SELECT items, size, i.n FROM i, n WHERE i.n < n.a")
def free_itemsets(spark, sf):
    return C.free_itemsets(catalog(spark, sf, "chat_turns")["chat_turns"], ["turn", "role"])


def _templates_sql() -> str:
    out = []
    for a in ORDER_ATTRS[1:]:
        if a == "r_name":
            continue
        out.append((C.Template("order_wide", (), (a,), "r_name", True), f"(SELECT count(*) FROM w WHERE {a} IS NOT NULL AND r_name IS NOT NULL) > 0"))
        out += [(C.Template("order_wide", (e,), (a,), "r_name"), f"EXISTS (SELECT 1 FROM w GROUP BY {a}, {e}, r_name HAVING count(*) > 1)") for e in ORDER_ATTRS[1:] if e not in (a, "r_name")]
    rows = " UNION ALL ".join(f"SELECT '{t.rule()}' AS template WHERE {c}" for t, c in out)
    return f"WITH w AS (SELECT * FROM ({ORDER_WIDE}) WHERE substr(md5('1|order_wide|' || o_orderkey), 1, 8) < '19999999') {rows}"


@query(_templates_sql())
def template_patterns(spark, sf):
    """Templates that have a valuation on a sample."""
    df = S.uniform_sample(catalog(spark, sf, "order_wide")["order_wide"], "order_wide", 0.1)
    return _rows(spark, [(str(t.rule()),) for t in C.mine_templates(df, "order_wide", ORDER_ATTRS[1:], ["r_name"])], "template string")


NATION = C.Template("order_wide", (), ("c_nationkey",), "r_name", True)
TURN = C.Template("chat_turns", (), ("turn",), "role", True)
SEGMENT = C.Template("order_noisy", ("o_custkey",), ("c_mktsegment",), "rn")


def _recovered(df: DataFrame) -> DataFrame:
    return longs(df.select(F.array_join("values", ",").alias("constants"), "head_value", "supp", "body_supp"))


@query(f"WITH w AS ({ORDER_WIDE}) SELECT c_nationkey::VARCHAR AS constants, r_name AS head_value, count(*) AS supp, count(*) AS body_supp FROM w GROUP BY c_nationkey, r_name")
def recover_constants(spark, sf):
    """nation -> region constants: every valid constant of a template by one aggregate."""
    return _recovered(C.recover(catalog(spark, sf, "order_wide")["order_wide"], NATION, 1, 0.9))


@query(f"WITH w AS ({ORDER_NOISY}), g AS (SELECT c_mktsegment, o_custkey, rn, count(*) AS n FROM w GROUP BY ALL), b AS (SELECT c_mktsegment, o_custkey, sum(n) AS n, sum(n * (n - 1)) AS agree FROM g GROUP BY ALL), s AS (SELECT c_mktsegment AS constants, NULL::VARCHAR AS head_value, sum(agree)::BIGINT AS supp, sum(n * (n - 1))::BIGINT AS body_supp FROM b GROUP BY ALL) SELECT * FROM s WHERE supp >= 0.85 * body_supp")
def recover_constants_pairs(spark, sf):
    """Constants of a two-variable template, read off qualifying pairs."""
    return _recovered(C.recover(catalog(spark, sf, "order_noisy")["order_noisy"], SEGMENT, 1, 0.85))


@query(f"WITH w AS ({ORDER_NOISY}), g AS (SELECT c_mktsegment, o_custkey, rn, count(*) AS n FROM w GROUP BY ALL), b AS (SELECT c_mktsegment, o_custkey, sum(n) AS n, sum(n * (n - 1)) AS agree FROM g GROUP BY ALL), s AS (SELECT c_mktsegment AS constants, NULL::VARCHAR AS head_value, sum(agree)::BIGINT AS supp, sum(n * (n - 1))::BIGINT AS body_supp FROM b GROUP BY ALL) SELECT * FROM s WHERE supp >= 0.85 * body_supp")
def recover_constants_naive(spark, sf):
    """The contrast that reads constants from all tuples."""
    return _recovered(C.recover(catalog(spark, sf, "order_noisy")["order_noisy"], SEGMENT, 1, 0.85, "all"))


@query("WITH c AS (SELECT turn, role, count(*) AS n FROM conversations GROUP BY ALL), b AS (SELECT turn, sum(n) AS t FROM c GROUP BY turn) SELECT turn || ' -> ' || role AS pattern, n AS supp FROM c JOIN b USING (turn) WHERE n >= 0.7 * t")
def recovered_tableau(spark, sf):
    """turn -> role as the rows of one tableau."""
    rows = C.recover_all(catalog(spark, sf, "chat_turns")["chat_turns"], [TURN], 1, 0.7)
    t = C.tableau(rows).select(F.explode("rows").alias("x"))
    return longs(t.select(F.concat_ws(" -> ", F.col("x.values")[0], F.col("x.head_value")).alias("pattern"), F.col("x.supp").alias("supp")))


SHAPES = [NATION, C.Template("order_wide", (), ("c_nationkey",), "n_name", True), C.Template("order_wide", (), ("c_mktsegment",), "r_name", True)]


@query(
    f"WITH w AS ({ORDER_WIDE}), x AS ("
    + " UNION ALL ".join(f"SELECT 'order_wide(t) & t.{t.fixed[0]} = _ -> t.{t.head} = _' AS shape, count(*) AS supp, sum(count(*)) OVER (PARTITION BY {t.fixed[0]}) AS body_supp FROM w GROUP BY {t.fixed[0]}, {t.head}" for t in SHAPES)
    + ") SELECT shape, count(*) AS n FROM x WHERE supp >= 0.9 * body_supp GROUP BY shape"
)
def tableau_shapes(spark, sf):
    """Rules that differ in constants only meet in one tableau: those read off the orders, by three templates."""
    df = catalog(spark, sf, "order_wide")["order_wide"]
    rules = [t.instance(r["values"], r.head_value) for t in SHAPES for r in C.recover(df, t, 1, 0.9).collect()]
    return _rows(spark, [(str(t.shape), len(t.rows)) for t in build_tableaux(rules)], "shape string, n long")


# -------------------------------------------------------------------------------------- gate


def _env(spark, sf, name="order_wide", attrs=None, ratio=0.1):
    attrs = attrs or ORDER_ATTRS
    df = catalog(spark, sf, name)[name].select(TID, *attrs)
    sample = S.uniform_sample(df, name, ratio) if ratio < 1 else df
    n = sample.count()
    rows = [(r["mask"], int(r.n)) for r in E.evidence(sample, attrs).collect()]
    return G.RuleEnv.of(rows, len(attrs), U.threshold(1e-4, n, n), 0.9, 3)


@query()
def gate_training_memory(spark, sf):
    """Supports that training asked for; they are kept for mining."""
    env = _env(spark, sf)
    G.pretrain(env, [ORDER_ATTRS.index(h) for h in ORDER_HEADS], 64, steps=3)
    return _rows(spark, [(b, h, float(n), float(s)) for (b, h), (n, s) in sorted(env.memory.items())], "body long, head int, body_supp double, supp double")


@query()
def gate_decisions(spark, sf):
    """What the gate makes of every first growth, scored where the candidates are."""
    env = _env(spark, sf)
    heads = [ORDER_ATTRS.index(h) for h in ORDER_HEADS]
    t = G.pretrain(env, heads, 200, steps=3)
    model = G.fit_gate(t.labels, env.m, epochs=60, rate=1e-3)
    cand = _rows(spark, [(h, 0, p) for h in heads for p in range(env.m) if p != h], "head int, body long, pred int")
    return G.filter_candidates(cand, model)


# -------------------------------------------------------------------------------------- pipelines and experiments

BASE = D.DiscoveryConfig(rounds=2, sequences=128, epochs=40)
NOISY_HEADS = ["rn", "c_nationkey", "c_mktsegment"]


def _report(spark, sf, settings: list[tuple[str, D.DiscoveryConfig]], name="order_noisy", attrs=None, heads=None, *, truth: bool = True, df: DataFrame | None = None) -> DataFrame:
    """One row a setting: what was found, how well, and at what cost. Time columns are wall seconds of this run."""
    attrs, heads = attrs or NOISY_ATTRS, heads or NOISY_HEADS
    df = df if df is not None else catalog(spark, sf, name)[name]
    true = D.discover(df, name, attrs, heads, replace(settings[0][1], sampler=None, rounds=1, gate=False)) if truth else None
    rows = []
    for label, cfg in settings:
        got = D.discover(df, name, attrs, heads, cfg)
        acc = D.accuracy(true, got) if true else {"precision": 1.0, "recall": 1.0, "recall_covered": 1.0}
        w = got.report.work
        rows.append((label, len(got.rules), len(got.patterns), len(got.cover), acc["precision"], acc["recall"], w.candidates, w.pruned_by_gate, got.report.sampled, bool(got.report.meets_alpha), got.report.mining_seconds()))
    return _rows(spark, rows, "setting string, rules int, patterns int, cover int, precision double, recall double, candidates long, pruned_by_gate long, sampled long, meets_alpha boolean, seconds double")


@query()
def discover_variants(spark, sf):
    """Ours, random sampling, all data, no gate, no recovery, neighbourhood sampling (whole, and one hop of 16), one round, sequential."""
    return _report(spark, sf, [(v, D.variant(v, BASE)) for v in D.VARIANTS])


@query()
def accuracy_by_ratio(spark, sf):
    return _report(spark, sf, [(f"r={r}", replace(BASE, ratio=r)) for r in (0.1, 0.2, 0.3, 0.4)], "doc_attrs", DOC_ATTRS, ["lang", "source"])


@query()
def accuracy_by_rounds(spark, sf):
    return _report(spark, sf, [(f"k={k}", replace(BASE, rounds=k)) for k in (1, 2, 4, 8)], "doc_attrs", DOC_ATTRS, ["lang", "source"])


@query()
def time_by_rounds(spark, sf):
    """Seconds over copied and altered tuples as rounds grow."""
    return _report(spark, sf, [(f"k={k}", replace(BASE, rounds=k, sampler="uniform")) for k in (1, 2, 4)], "tax_like", NOISY_ATTRS, ["rn"], truth=False)


@query()
def cost_by_sigma(spark, sf):
    return _report(spark, sf, [(f"sigma={s:g}", replace(BASE, sigma=s, sampler=sampler)) for s in (1e-5, 1e-3, 1e-1) for sampler in ("uniform", None)], truth=False)


@query()
def cost_by_delta(spark, sf):
    return _report(spark, sf, [(f"delta={d}", replace(BASE, delta=d)) for d in (0.8, 0.9, 0.95)], "doc_attrs", DOC_ATTRS, ["lang"], truth=False)


@query(
    "WITH n AS (SELECT greatest(1, ceil(1e-4::DOUBLE * count(*) * count(*))) AS sigma FROM orders), b(beta) AS (VALUES (0.6::DOUBLE), (0.7), (0.8), (0.9), (0.95)), "
    "x AS (SELECT beta, sigma * 0.01::DOUBLE AS area, sigma * 0.01::DOUBLE * pow(beta, 5) AS mean FROM b, n), l AS (SELECT *, ceil(round(mean + 1, 9)) AS low FROM x), "
    "s AS (SELECT *, exp(-pow(beta, -4) * (low - mean) * (low - mean) / (3 * area)) AS success FROM l), "
    "k AS (SELECT *, CASE WHEN success >= 1 THEN 1 WHEN success > 0 THEN ceil(round(ln(0.1) / ln(1 - success), 9)) ELSE 9 END AS k FROM s) "
    "SELECT beta, least(greatest(k, 1), 8)::INT AS k, low::BIGINT AS sigma_s, round(0.9 * 0.975 / 1.025, 9) AS delta_s, k > 8 AS capped FROM k"
)
def rounds_by_beta(spark, sf):
    """Planned rounds and thresholds as the recall target moves."""
    n = read(spark, sf, "orders").count()
    rows = []
    for beta in (0.6, 0.7, 0.8, 0.9, 0.95):
        p = S.plan_rounds(0.1, beta, U.threshold(1e-4, n, n))
        rows.append((beta, p.k, p.sigma, round(p.delta, 9), p.capped))
    return _rows(spark, rows, "beta double, k int, sigma_s long, delta_s double, capped boolean")


@query()
def cost_by_size(spark, sf):
    """Mining copied and altered tuples at fractions of their number."""
    full = catalog(spark, sf, "tax_like")["tax_like"]
    out = None
    for share in (0.2, 0.6, 1.0):
        part = S.uniform_sample(full, "tax_like", share)
        one = _report(spark, sf, [(f"share={share}", replace(BASE, sampler="uniform"))], "tax_like", NOISY_ATTRS, ["rn"], truth=False, df=part)
        out = one if out is None else out.unionByName(one)
    return out


@query()
def baselines_compared(spark, sf):
    """Ours against the evidence-set miners on one relation: rules found, and seconds."""
    import time

    df = catalog(spark, sf, "doc_attrs")["doc_attrs"].persist()
    n = df.count()
    rows = []
    for label, run in (
        ("ours", lambda: len(D.discover(df, "doc_attrs", DOC_ATTRS, ["lang"], BASE).rules)),
        ("ours, all data", lambda: len(D.discover(df, "doc_attrs", DOC_ATTRS, ["lang"], replace(BASE, sampler=None, rounds=1, recover=False)).rules)),
        ("denial constraints", lambda: len(B.mine_dc_evidence(df, DOC_ATTRS, most_rows=50_000))),
        ("evidence rules", lambda: len(B.mine_rules_evidence(df, DOC_ATTRS, ["lang"], (), U.threshold(1e-4, n, n), 0.9, 2, most_rows=50_000))),
    ):
        began = time.perf_counter()
        found = run()
        rows.append((label, found, time.perf_counter() - began))
    return _rows(spark, rows, "method string, found int, seconds double")


@query()
def gate_costs(spark, sf):
    """Seconds to label and to train as the number of fine-tuning sequences grows."""
    import time

    env = _env(spark, sf)
    heads = [ORDER_ATTRS.index(h) for h in ORDER_HEADS]
    t = G.pretrain(env, heads, 64, steps=3)
    base = G.fit_gate(t.labels, env.m, epochs=20, rate=1e-3)
    rows = []
    for k in (10, 50, 90):
        a = time.perf_counter()
        labels = G.label_sequences(env, t.q, heads, k)
        b = time.perf_counter()
        G.fit_gate(labels, env.m, epochs=20, rate=1e-3, start=base)
        rows.append((k, len(labels), b - a, time.perf_counter() - b))
    return _rows(spark, rows, "sequences int, labels int, label_seconds double, train_seconds double")


@query(f"WITH {MATCHES} SELECT count(*) AS body_supp, count(*) FILTER (md5(a.text) = md5(b.text)) AS supp FROM scored JOIN documents a ON a.doc_id = x JOIN documents b ON b.doc_id = y WHERE score >= 0.8 AND a.lang = b.lang AND a.n_chars // 100 = b.n_chars // 100")
def entity_rule(spark, sf):
    """Similar text, same language and similar length give the same document."""
    d = read(spark, sf, "documents").select("doc_id", "text", "lang", F.md5("text").alias("text_hash"), F.expr("n_chars div 100").alias("hundreds"))
    from ..sources.catalog import Catalog

    cat = Catalog(spark).add("docs", d, ["doc_id"])
    store = M.value_pairs(cat, M.jaccard_model(0.8), ("docs", "text"), within=("lang", "hundreds")).persist()
    rule = Rule((("t", "docs"), ("s", "docs")), frozenset({ModelCmp("jaccard@0.8", "t", "text", "s", "text"), same("lang"), same("hundreds")}), same("text_hash"))
    return longs(U.SupportPlanner(cat, {"jaccard@0.8": store}).measure(rule).select("body_supp", "supp"))


@query(f"WITH {MATCHES} SELECT count(*) AS body_supp, count(*) FILTER (score >= 0.5) AS supp FROM documents a JOIN documents b ON substr(a.text, 1, 40) = substr(b.text, 1, 40) AND a.n_chars = b.n_chars AND a.doc_id <> b.doc_id LEFT JOIN scored ON x = a.doc_id AND y = b.doc_id")
def explain_model(spark, sf):
    """A rule whose head is a model: equal beginnings and lengths explain why the matcher says yes."""
    d = read(spark, sf, "documents")
    from ..sources.catalog import Catalog

    cat = Catalog(spark).add("docs", d.withColumn("pre", F.substring("text", 1, 40)), ["doc_id"])
    store = M.value_pairs(cat, M.jaccard_model(0.5), ("docs", "text"), within=("pre", "n_chars")).persist()
    head = ModelCmp("jaccard@0.5", "t", "text", "s", "text")
    rule = Rule((("t", "docs"), ("s", "docs")), frozenset({same("pre"), same("n_chars")}), head)
    return longs(U.SupportPlanner(cat, {"jaccard@0.5": store}).measure(rule).select("body_supp", "supp"))


@query("SELECT count(*) AS supp FROM customer c JOIN nation n ON c_nationkey = n_nationkey JOIN supplier s ON s_nationkey = n_nationkey")
def link_model_pairs(spark, sf):
    """Links between customers and suppliers of one nation as a pair model."""
    return M.model_pairs(catalog(spark, sf, "customer", "supplier"), M.link_model(), ("customer", "c_nationkey"), ("supplier", "s_nationkey")).agg(F.count("*").alias("supp"))


# -------------------------------------------------------------------------------------- using rules

NATION_RN = fd("order_noisy", ["o_custkey"], "rn")


@query(f"WITH w AS ({ORDER_NOISY}) SELECT a.o_orderkey AS t0, b.o_orderkey AS s0 FROM w a JOIN w b ON a.o_custkey = b.o_custkey AND a.o_orderkey <> b.o_orderkey WHERE a.rn <> b.rn")
def violations(spark, sf):
    return A.violations(NATION_RN, catalog(spark, sf, "order_noisy"))


@query(f"WITH w AS ({ORDER_NOISY}), c AS (SELECT c_nationkey, rn, count(*) AS n FROM w GROUP BY ALL), m AS (SELECT c_nationkey, rn AS expected FROM c QUALIFY row_number() OVER (PARTITION BY c_nationkey ORDER BY n DESC, rn) = 1) SELECT o_orderkey AS tid, rn AS found, expected FROM w JOIN m USING (c_nationkey) WHERE rn <> expected")
def detect_errors(spark, sf):
    return A.detect_errors(catalog(spark, sf, "order_noisy")["order_noisy"], ["c_nationkey"], "rn")


@query(f"WITH w AS ({ORDER_NOISY}) SELECT o_orderkey, r_name AS rn FROM w")
def repair_majority(spark, sf):
    """The noise is gone: each nation's majority is its true region."""
    return A.repair_majority(catalog(spark, sf, "order_noisy")["order_noisy"], ["c_nationkey"], "rn").select("o_orderkey", "rn")


@query("SELECT doc_id AS tid, min(doc_id) OVER (PARTITION BY md5(text)) AS entity FROM documents")
def resolve_entities(spark, sf):
    return A.resolve_entities(catalog(spark, sf, "doc_attrs")["doc_attrs"], [["text_hash"]])


_RANK = f"WITH w AS ({ORDER_WIDE}), c AS ({conf_sql('w', CONF_RULES)}), d AS (SELECT *, round(supp / nullif(body_supp, 0), 6) AS conf FROM c)"


@query(f"{_RANK} SELECT * FROM d QUALIFY row_number() OVER (PARTITION BY head ORDER BY conf DESC, supp DESC, body) <= 2")
def topk_rules(spark, sf):
    """The two best rules of each head (a report)."""
    df = confidence_pairs(spark, sf)
    return A.top_k(df, 2, [F.col("conf").desc(), F.col("supp").desc(), F.col("body")], ["head"]).drop("rank")


def _two_samples(spark, sf) -> list[DataFrame]:
    df = catalog(spark, sf, "order_noisy")["order_noisy"]
    rules = [([a], "rn") for a in ("o_custkey", "c_nationkey", "c_mktsegment", "o_orderstatus")]
    return [U.confidences(x, rules).filter("conf >= 0.9").select("body", "head") for x in (df, S.uniform_sample(df, "order_noisy", 0.1, 1))]


_TWO = f"WITH w AS ({ORDER_NOISY}), v AS (SELECT * FROM w WHERE substr(md5('1|order_noisy|' || o_orderkey), 1, 8) < '19999999'), " + ", ".join(f"{n} AS (SELECT body, head FROM ({conf_sql(t, [([x], 'rn') for x in ('o_custkey', 'c_nationkey', 'c_mktsegment', 'o_orderstatus')])}) WHERE supp >= 0.9 * body_supp AND body_supp > 0)" for n, t in (("a", "w"), ("b", "v")))


@query(f"{_TWO} SELECT * FROM a EXCEPT SELECT * FROM b")
def missed_rules_except(spark, sf):
    a, b = _two_samples(spark, sf)
    return a.exceptAll(b)


@query(f"{_TWO} SELECT * FROM a INTERSECT SELECT * FROM b")
def stable_rules_intersect(spark, sf):
    a, b = _two_samples(spark, sf)
    return a.intersect(b)


@query(f"{_TWO} SELECT round((SELECT count(*) FROM b SEMI JOIN a USING (body, head)) / greatest(1, (SELECT count(*) FROM b)), 6) AS prec, round(CASE WHEN (SELECT count(*) FROM a) = 0 THEN 1.0 ELSE (SELECT count(*) FROM a SEMI JOIN b USING (body, head)) / (SELECT count(*) FROM a) END, 6)::DOUBLE AS rec")
def precision_recall(spark, sf):
    a, b = ([fd("order_noisy", [r.body], r["head"]) for r in x.collect()] for x in _two_samples(spark, sf))
    return _rows(spark, [(round(R.precision(b, a), 6) if b else 0.0, round(R.recall(a, b), 6))], "prec double, rec double")


# -------------------------------------------------------------------------------------- operators around the methods


@query("SELECT a.event_id, p.value AS last_purchase FROM events a ASOF LEFT JOIN (SELECT user_id, ts, max(value) AS value FROM events WHERE event_type = 'purchase' GROUP BY ALL) p ON a.user_id = p.user_id AND a.ts >= p.ts")
def asof_event(spark, sf):
    """Each event with its user's latest purchase so far."""
    e = read(spark, sf, "events")
    p = e.filter("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("value").alias("value"))
    return A.asof_join(e.select("event_id", "user_id", "ts"), p, "user_id", "ts", "value", "last_purchase").select("event_id", "last_purchase")


@query("SELECT a.event_id AS left_id, b.event_id AS right_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE")
def interval_event_pairs(spark, sf):
    e = read(spark, sf, "events").select("event_id", "user_id", "ts")
    a, b = e.select(F.col("event_id").alias("left_id"), "user_id", F.col("ts").alias("lts")), e.select(F.col("event_id").alias("right_id"), "user_id", F.col("ts").alias("rts"))
    return A.interval_join(a, b, "user_id", "lts", "rts", 600).filter("rts > lts").select("left_id", "right_id")


@query("SELECT count(*) AS n FROM documents a JOIN documents b ON a.lang = b.lang AND abs(a.n_chars - b.n_chars) <= 5 AND a.doc_id < b.doc_id")
def band_join_lengths(spark, sf):
    """Documents of nearly equal length: a numeric tolerance as a banded equi-join."""
    d = read(spark, sf, "documents")
    a, b = d.select(F.col("doc_id").alias("a"), F.col("lang").alias("la"), F.col("n_chars").alias("x")), d.select(F.col("doc_id").alias("b"), F.col("lang").alias("lb"), F.col("n_chars").alias("y"))
    return A.band_join(a, b, "x", "y", 5.0).filter("la = lb AND a < b").agg(F.count("*").alias("n"))


@query("WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, min(ts) AS start_at, max(ts) + INTERVAL 30 MINUTE AS end_at, count(*) AS n FROM s GROUP BY user_id, k")
def session_counts(spark, sf):
    return A.sessions(read(spark, sf, "events"), "user_id", "ts")


@query("SELECT date_trunc('hour', ts) AS start_at, event_type, count(*) AS n FROM events GROUP BY ALL")
def tumbling_counts(spark, sf):
    return V.tumbling(read(spark, sf, "events"))


@query("SELECT time_bucket(INTERVAL 15 MINUTE, ts) - k * INTERVAL 15 MINUTE AS start_at, event_type, count(*) AS n FROM events, range(4) t(k) GROUP BY ALL")
def sliding_counts(spark, sf):
    return V.tumbling(read(spark, sf, "events"), width="1 hour", slide="15 minutes")


@query("SELECT (props->>'k')::INT AS k, count(*) AS n FROM events GROUP BY ALL")
def json_attr_counts(spark, sf):
    return catalog(spark, sf, "event_attrs")["event_attrs"].groupBy("k").agg(F.count("*").alias("n"))


@query("SELECT coalesce(sum(n * (n - 1)), 0)::BIGINT AS supp FROM (SELECT count(*) AS n FROM events GROUP BY (props->>'k')::INT)")
def json_attr_support(spark, sf):
    return longs(U.group_square(catalog(spark, sf, "event_attrs")["event_attrs"], ["k"]))


@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), (o_orderstatus, o_orderpriority))")
def grouping_sets_support(spark, sf):
    """Several bodies in one pass."""
    read(spark, sf, "orders").createOrReplaceTempView("orders_view")
    return spark.sql("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders_view GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), (o_orderstatus, o_orderpriority))")


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity)::DOUBLE AS q FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def rollup_counts(spark, sf):
    return read(spark, sf, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("q"))


@query(f"WITH w AS ({DOCS}) SELECT lang, count(*) FILTER (quality = 0) AS q0, count(*) FILTER (quality = 1) AS q1 FROM w WHERE quality IS NOT NULL GROUP BY lang")
def pivot_quality(spark, sf):
    df = catalog(spark, sf, "doc_labelled")["doc_labelled"]
    got = df.groupBy("lang").pivot("quality", [0, 1]).agg(F.count(F.lit(1)))
    return got.select("lang", F.coalesce("0", F.lit(0)).alias("q0"), F.coalesce("1", F.lit(0)).alias("q1"))


@query("SELECT c_nationkey, round(-sum(p * log2(p)), 6) AS entropy FROM (SELECT c_nationkey, count(*) / sum(count(*)) OVER (PARTITION BY c_nationkey) AS p FROM customer GROUP BY c_nationkey, c_mktsegment) GROUP BY c_nationkey")
def group_entropy(spark, sf):
    got = X.entropy_of(read(spark, sf, "customer"), ["c_nationkey"], "c_mktsegment")
    return got.select("c_nationkey", F.round("entropy", 6).alias("entropy"))


@query("SELECT conv_id, turn, role, lag(role) OVER w AS before, lead(role) OVER w AS after FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)")
def turn_neighbours(spark, sf):
    w = Window.partitionBy("conv_id").orderBy("turn")
    return read(spark, sf, "conversations").select("conv_id", "turn", "role", F.lag("role").over(w).alias("before"), F.lead("role").over(w).alias("after"))


@query("SELECT count(*) AS n, count(DISTINCT l_shipdate) AS d FROM lineitem")
def lineitem_numbered(spark, sf):
    """Dense tuple ids for a relation without a key."""
    got = catalog(spark, sf, "lineitem")["lineitem"]
    return got.agg(F.count_distinct(TID).alias("n"), F.count_distinct("l_shipdate").alias("d"))


@query("SELECT 'pairs' AS mode, sum(n * (n - 1))::BIGINT AS supp FROM (SELECT count(*) AS n FROM nation GROUP BY n_regionkey) UNION ALL SELECT 'valuations', sum(n * n)::BIGINT FROM (SELECT count(*) AS n FROM nation GROUP BY n_regionkey) UNION ALL SELECT 'unordered', (sum(n * (n - 1)) / 2)::BIGINT FROM (SELECT count(*) AS n FROM nation GROUP BY n_regionkey)")
def pair_modes(spark, sf):
    """What counts as a pair: ordered, all valuations, unordered."""
    cat = catalog(spark, sf, "nation")
    rule = fd("nation", ["n_regionkey"], "n_name")
    out = None
    for label, mode in (("pairs", "ordered"), ("valuations", "all"), ("unordered", "unordered")):
        one = U.SupportPlanner(cat, mode=mode).count(rule, rule.body).select(F.lit(label).alias("mode"), "supp")
        out = one if out is None else out.unionByName(one)
    return longs(out)


@query("WITH w AS (SELECT * FROM customer WHERE c_mktsegment = 'BUILDING') SELECT coalesce(sum(n * (n - 1)), 0)::BIGINT AS supp FROM (SELECT count(*) AS n FROM w GROUP BY c_nationkey)")
def conditional_dependency(spark, sf):
    """A dependency that holds under a constant, as a rule shape."""
    cat = catalog(spark, sf, "customer")
    rule = cfd("customer", ["c_nationkey"], "c_name", {"c_mktsegment": "BUILDING"})
    return longs(U.SupportPlanner(cat).count(rule, rule.body))


@query("SELECT count(*) AS supp FROM customer a JOIN customer b ON a.c_nationkey = b.c_nationkey AND a.c_custkey <> b.c_custkey WHERE a.c_mktsegment = 'BUILDING'")
def support_one_sided_constant(spark, sf):
    cat = catalog(spark, sf, "customer")
    rule = Rule((("t", "customer"), ("s", "customer")), frozenset({same("c_nationkey"), ConstCmp("t", "c_mktsegment", "BUILDING")}), same("c_name"))
    return longs(U.SupportPlanner(cat).count(rule, rule.body))


@query("SELECT count(*) AS supp FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_partkey WHERE a.l_orderkey <> a.l_partkey OR b.l_orderkey <> b.l_partkey OR a.l_orderkey <> b.l_orderkey OR a.l_linenumber <> b.l_linenumber OR a.l_suppkey <> b.l_suppkey OR a.l_extendedprice <> b.l_extendedprice")
def support_self_cross(spark, sf):
    """Equality across two attributes of one relation: a tuple paired with itself does not count."""
    cat = catalog(spark, sf, "lineitem")
    rule = Rule((("t", "lineitem"), ("s", "lineitem")), frozenset({AttrCmp("t", "l_orderkey", "s", "l_partkey")}), same("l_suppkey"))
    return longs(U.SupportPlanner(cat).count(rule, rule.body))


def flagship(spark: SparkSession, sf: str) -> DataFrame:
    """Discovered, validated and reduced rules for the region of an order."""
    got = D.discover(catalog(spark, sf, "order_wide")["order_wide"], "order_wide", ORDER_ATTRS, ORDER_HEADS, replace(BASE, ratio=0.3))
    rows = [(str(r), *map(int, got.measured[r])) for r in got.cover]
    return _rows(spark, rows, "rule string, supp long, body_supp long").withColumn("conf", F.round(U.confidence(), 6))


@query()
def discovered_cover(spark, sf):
    return flagship(spark, sf)
