"""Using rules on data: violations, repair, entity resolution, and the relational operators around them."""

from __future__ import annotations

import tempfile
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import AttrCmp, ModelCmp, Rule
from ..sources.catalog import TID, Catalog


def violations(rule: Rule, cat: Catalog, store: DataFrame | None = None) -> DataFrame:
    """Tuples (or pairs of tuples) that satisfy the body and not the head, as ids t0 (and s0).

    For equality rules only tuples of groups whose heads disagree are joined, so clean groups cost one aggregate.
    """
    if len(rule.atoms) == 1:
        df = cat[rule.atoms[0][1]]
        for p in rule.body:
            df = df.filter(p.to_column(lambda v, a: F.col(a)))
        return df.filter(~F.coalesce(rule.head.to_column(lambda v, a: F.col(a)), F.lit(False))).select(F.col(TID).alias("t0"))
    (t, rt), (s, rs) = rule.atoms
    left, right = cat[rt].alias("t"), cat[rs].alias("s")
    names = {t: "t", s: "s"}
    col = lambda v, a: F.col(f"{names[v]}.{a}")
    cond = None
    for p in rule.body:
        c = p.to_column(col) if not isinstance(p, ModelCmp) else None
        if c is not None:
            cond = c if cond is None else cond & c
    if store is not None:
        pairs = store.alias("m")
        met = pairs.join(left, F.col("m.ltid") == F.col(f"t.{TID}")).join(right, F.col("m.rtid") == F.col(f"s.{TID}"))
        met = met.filter(cond) if cond is not None else met
    else:
        keys = [p.la for p in rule.body if isinstance(p, AttrCmp) and p.la == p.ra and p.op == "="]
        head = rule.head
        if rt == rs and keys and isinstance(head, AttrCmp) and head.la == head.ra:
            odd = cat[rt].groupBy(*keys).agg(F.min(head.la).alias("__lo"), F.max(head.la).alias("__hi"), F.count_if(F.col(head.la).isNull()).alias("__null")).filter("__lo <> __hi OR __null > 0").select(*keys)
            left = cat[rt].join(odd, keys, "left_semi").alias("t")
            right = cat[rt].join(odd, keys, "left_semi").alias("s")
        met = left.join(right, cond)
    bad = ~F.coalesce(rule.head.to_column(col), F.lit(False))
    out = met.filter(bad)
    if rt == rs:
        out = out.filter(F.col(f"t.{TID}") != F.col(f"s.{TID}"))
    return out.select(F.col(f"t.{TID}").alias("t0"), F.col(f"s.{TID}").alias("s0"))


def holds(rule: Rule, cat: Catalog, store: DataFrame | None = None) -> bool:
    """Whether the database satisfies the rule."""
    return violations(rule, cat, store).limit(1).isEmpty()


def satisfies_all(rules: Sequence[Rule], cat: Catalog) -> bool:
    return all(holds(r, cat) for r in rules)


def majority(df: DataFrame, keys: Sequence[str], attr: str) -> DataFrame:
    """(keys..., value, n, total): the most frequent value of each group, ties by the value."""
    own = [f"__k{i}" for i in range(len(keys))]
    counts = df.dropna(subset=[*keys, attr]).groupBy(*[F.col(k).alias(o) for k, o in zip(keys, own)], F.col(attr).alias("__v")).agg(F.count("*").alias("__n"))
    best = counts.groupBy(*own).agg(F.min(F.struct((-F.col("__n")).alias("less"), F.col("__v").alias("value"))).alias("__x"), F.sum("__n").alias("__total"))
    return best.select(*[F.col(o).alias(k) for k, o in zip(keys, own)], F.col("__x.value").alias("value"), (-F.col("__x.less")).alias("n"), F.col("__total").alias("total"))


def _expected(df: DataFrame, keys: Sequence[str], attr: str, least_share: float | None = None) -> DataFrame:
    """``df`` with its group's majority as ``__expected`` (null for groups where it holds too little)."""
    m = majority(df, keys, attr)
    m = m.filter(F.col("n") > F.lit(least_share) * F.col("total")) if least_share is not None else m
    m = m.select(*[F.col(k).alias(f"__m{i}") for i, k in enumerate(keys)], F.col("value").alias("__expected"))
    cond = None
    for i, k in enumerate(keys):
        c = F.col(k) == F.col(f"__m{i}")
        cond = c if cond is None else cond & c
    return df.join(m, cond, "left").drop(*[f"__m{i}" for i in range(len(keys))])


def detect_errors(df: DataFrame, keys: Sequence[str], attr: str) -> DataFrame:
    """Tuples whose value is not their group's majority: (tid, found, expected)."""
    met = _expected(df, keys, attr).filter(F.col(attr).isNotNull() & (F.col(attr) != F.col("__expected")))
    return met.select(F.col(TID).alias("tid"), F.col(attr).alias("found"), F.col("__expected").alias("expected"))


def repair_majority(df: DataFrame, keys: Sequence[str], attr: str, least_share: float = 0.5) -> DataFrame:
    """``df`` with ``attr`` set to its group's majority where that holds more than ``least_share`` of the group."""
    return _expected(df, keys, attr, least_share).withColumn(attr, F.coalesce("__expected", attr)).drop("__expected")


def cut(df: DataFrame) -> DataFrame:
    """Checkpoint in the session's shared folder; only a local session without one gets a folder of its own."""
    sc = df.sparkSession.sparkContext
    if sc.getCheckpointDir() is None:
        named = sc.getConf().get("spark.checkpoint.dir")
        if not named and not (sc.master.startswith("local") and not sc.master.startswith("local-cluster")):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoints-"))
    return df.checkpoint()


def min_label_components(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """(node, component): iterative minimum labels with pointer jumping; ``edges`` (a, b) may have any direction."""
    both = edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct()
    both = cut(both)
    lab = cut(nodes.select("node", F.col("node").alias("component")))
    while True:
        near = both.join(lab, both.b == lab.node).groupBy(F.col("a").alias("node")).agg(F.min("component").alias("m"))
        nxt = lab.join(near, "node", "left").select("node", F.least("component", F.coalesce("m", "component")).alias("component"))
        up = nxt.select(F.col("node").alias("component"), F.col("component").alias("top"))
        nxt = cut(nxt.join(up, "component", "left").select("node", F.coalesce("top", "component").alias("component")))
        if nxt.join(lab.withColumnRenamed("component", "old"), "node").filter("component <> old").isEmpty():
            return nxt
        lab = nxt


def resolve_entities(df: DataFrame, rules: Sequence[Sequence[str]], store: DataFrame | None = None) -> DataFrame:
    """(tid, entity): tuples that agree on all attributes of any rule, or that a pair model links, are one entity.

    A rule's groups give star edges to their smallest tuple, never all pairs.
    """
    links = None
    for attrs in rules:
        low = df.dropna(subset=list(attrs)).groupBy(*attrs).agg(F.min(TID).alias("a"), F.count("*").alias("n")).filter("n > 1")
        one = df.join(low, list(attrs)).filter(F.col("a") != F.col(TID)).select("a", F.col(TID).alias("b"))
        links = one if links is None else links.unionByName(one)
    if store is not None:
        one = store.filter("ltid < rtid").select(F.col("ltid").alias("a"), F.col("rtid").alias("b"))
        links = one if links is None else links.unionByName(one)
    return min_label_components(df.select(F.col(TID).alias("node")), links).select(F.col("node").alias("tid"), F.col("component").alias("entity"))


# --------------------------------------------------------------------------------------
# Joins that Spark lacks


def asof_join(left: DataFrame, right: DataFrame, by: str, ts: str, value: str, as_name: str) -> DataFrame:
    """Each left row with the value of the latest right row at or before it: one union, one window, no pairs."""
    a = left.withColumn("__side", F.lit(1)).withColumn("__v", F.lit(None).cast(dict(right.dtypes)[value]))
    b = right.select(by, ts, F.col(value).alias("__v")).withColumn("__side", F.lit(0))
    for c in left.columns:
        if c not in (by, ts):
            b = b.withColumn(c, F.lit(None).cast(dict(left.dtypes)[c]))
    w = Window.partitionBy(by).orderBy(ts, "__side").rowsBetween(Window.unboundedPreceding, 0)
    out = a.select(*left.columns, "__side", "__v").unionByName(b.select(*left.columns, "__side", "__v")).withColumn(as_name, F.last("__v", ignorenulls=True).over(w))
    return out.filter("__side = 1").select(*left.columns, as_name)


def band_join(left: DataFrame, right: DataFrame, x: str, y: str, width: float) -> DataFrame:
    """Pairs with |x - y| <= width: an equi-join on buckets of that width and their neighbours."""
    a = left.withColumn("__k", F.floor(F.col(x) / width))
    b = right.withColumn("__k", F.explode(F.array(*[F.floor(F.col(y) / width) + d for d in (-1, 0, 1)])))
    return a.join(b, "__k").filter(F.abs(F.col(x) - F.col(y)) <= width).drop("__k")


def interval_join(left: DataFrame, right: DataFrame, by: str, lts: str, rts: str, seconds: int) -> DataFrame:
    """Pairs of one key with the right one at most ``seconds`` after the left one."""
    micros = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    bucket = lambda c: F.floor(micros(c) / 1_000_000 / seconds)
    a = left.withColumn("__k", bucket(lts))
    b = right.withColumn("__k", F.explode(F.array(bucket(rts), bucket(rts) - 1)))
    near = (micros(rts) - micros(lts)).between(0, seconds * 1_000_000)
    return a.join(b, ["__k", by]).filter(near).drop("__k")


def sessions(df: DataFrame, by: str, ts: str, minutes: int = 30) -> DataFrame:
    """(by, session start, end, n) of runs of rows with gaps below ``minutes``."""
    return df.groupBy(by, F.session_window(ts, f"{minutes} minutes").alias("w")).agg(F.count("*").alias("n")).select(by, F.col("w.start").alias("start_at"), F.col("w.end").alias("end_at"), "n")


def top_k(df: DataFrame, k: int, order: Sequence[Column], by: Sequence[str] = ()) -> DataFrame:
    if not by:
        return df.orderBy(*order).limit(k)
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).filter(F.col("rank") <= k)


