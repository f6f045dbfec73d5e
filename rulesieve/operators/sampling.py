"""Samples of a database: uniform, random walks over the tuple graph, pair neighbourhoods, and their planning.

Tuples are the vertices of a virtual graph; two are adjacent if they agree on an attribute of the predicate space
or a pair model links them. The graph is never built: position lists (value -> numbered tuples) and pair stores
answer each step. All rounds and all walkers move together, so a step is one join whatever their number.

Random choices are hashes of (seed, round, walker, step), so a sample can be made again, and in SQL.
"""

from __future__ import annotations

import math
from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.catalog import TID, Catalog, number_rows
from .apply import cut

WALK_BATCH = 1.3
#: Tuples of a relation to one sub-list of a position list, and walks to one bucket of a running sum.
LIST_ROWS, BUCKET_WALKS = 1_000_000, 100_000
#: Walks and list entries to one block of walks and tuples, parts in which the neighbours of a value are met, tuples to one batch.
BLOCK_WALKS, BLOCK_ENTRIES, VALUE_PARTS, BATCH_TUPLES = 1_000, 2_000_000, 16, 500_000
NEVER = np.iinfo(np.int32).max


def hex_share(*parts: Column) -> Column:
    """A number in [0, 1) from the first 13 hex digits of an md5."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", *[p.cast("string") for p in parts])), 1, 13), 16, 10).cast("double") / float(16**13)


def sample_mark(seed: int, relation: str, tid: Column) -> Column:
    return F.md5(F.concat_ws("|", F.lit(str(seed)), F.lit(relation), tid.cast("string")))


def uniform_sample(df: DataFrame, relation: str, ratio: float, seed: int = 1) -> DataFrame:
    """Rows whose hash falls in the first ``ratio`` of the range."""
    if ratio >= 1:
        return df
    return df.filter(F.substring(sample_mark(seed, relation, F.col(TID)), 1, 8) < F.lit(f"{int(ratio * 0xFFFFFFFF):08x}"))


def exact_sample(df: DataFrame, relation: str, size: int, seed: int = 1) -> DataFrame:
    """``size`` rows by smallest hash."""
    return df.orderBy(sample_mark(seed, relation, F.col(TID)), F.col(TID)).limit(size)


def stratified_sample(df: DataFrame, column: str, fractions: dict, seed: int = 1) -> DataFrame:
    """Of each stratum its fraction, by hash of the tuple id; strata without a fraction are left out."""
    least = F.lit(0.0)
    for value, share in fractions.items():
        least = F.when(F.col(column) == F.lit(value), F.lit(float(share))).otherwise(least)
    return df.filter(hex_share(F.lit(seed), F.lit("stratum"), F.col(TID)) < least)


def focused_pairs(df: DataFrame, attr: str, ratio: float, seed: int = 1) -> DataFrame:
    """(ltid, rtid): a hashed share of the pairs that agree on ``attr``, drawn without listing the others.

    A pair is drawn through its tuples: the left tuple picks positions of its group.
    """
    p = position_lists(df, [attr])
    left = p.withColumn("k", F.ceil(F.col("size") * ratio).cast("int")).withColumn("draw", F.explode(F.sequence(F.lit(1), F.col("k"))))
    left = left.withColumn("want", (F.floor(hex_share(F.lit(seed), F.col("tid"), F.col("draw")) * F.col("size")) + 1).cast("int"))
    right = p.select("attr", "value", F.col("pos").alias("want"), F.col("tid").alias("rtid"))
    return left.join(right, ["attr", "value", "want"]).filter("tid <> rtid").select(F.col("tid").alias("ltid"), "rtid").distinct()


def progressive_sample(cat: Catalog, relation: str, mine, start: float = 0.05, grow: float = 2.0, seed: int = 1) -> tuple[float, object]:
    """Grow a uniform sample until what ``mine`` finds stays the same twice."""
    ratio, last = start, None
    while True:
        found = mine(uniform_sample(cat[relation], relation, ratio, seed))
        if found == last or ratio >= 1:
            return ratio, found
        last, ratio = found, min(1.0, ratio * grow)


# --------------------------------------------------------------------------------------
# Position lists


def position_lists(df: DataFrame, attrs: Sequence[str], n: int | None = None) -> DataFrame:
    """(attr, value, tid, pos, size): every value's tuples numbered 1..size; values of one tuple are dropped.

    Tuples are numbered within sub-lists by hash, about ``LIST_ROWS`` tuples of the relation to each, and the sub-lists of
    a value follow each other; so no task numbers all tuples of a frequent value.
    """
    lists = max(1, -(-(n if n is not None else df.count()) // LIST_ROWS))
    items = df.select(F.col(TID).alias("tid"), F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(a).cast("string").alias("value")) for a in attrs])).alias("x"))
    items = items.select("tid", "x.attr", "x.value", F.pmod(F.xxhash64("tid"), F.lit(lists)).alias("part")).filter("value is not null")
    whole = Window.partitionBy("attr", "value")
    sizes = items.groupBy("attr", "value", "part").agg(F.count("*").alias("k"))
    sizes = sizes.select("attr", "value", "part", (F.sum("k").over(whole.orderBy("part")) - F.col("k")).alias("before"), F.sum("k").over(whole).alias("size")).filter("size > 1")
    own = items.withColumn("r", F.row_number().over(Window.partitionBy("attr", "value", "part").orderBy("tid")))
    met = own.join(sizes, ["attr", "value", "part"])
    return met.select("attr", "value", "tid", (F.col("before") + F.col("r")).cast("int").alias("pos"), F.col("size").cast("int").alias("size"))


def selective(lists: DataFrame, n: int, most_share: float) -> DataFrame:
    """Position lists without groups of more than ``most_share`` of the tuples (edges of low selectivity)."""
    return lists.filter(F.col("size") <= max(2, int(n * most_share)))


# --------------------------------------------------------------------------------------
# Walks


def walk_sample(df: DataFrame, attrs: Sequence[str], ratio: float, *, length: int = 4, stop: float = 0.2, seed: int = 42, rounds: int = 1, lists: DataFrame | None = None, store: DataFrame | None = None, choice: str = "edge", edges: str = "predicate", most_share: float = 1.0) -> DataFrame:
    """(round, tid): all tuples visited by random walks, walk after walk, until a round holds ``ratio`` of the tuples.

    A walk starts anywhere and makes at most ``length`` steps, stopping before each with probability ``stop``.
    ``choice='edge'`` moves along a random agreeing (attribute, partner); ``'uniform'`` accepts a partner with the
    inverse of the number of attributes agreed on, so that all neighbours are equally likely. ``edges='any'`` is
    the conventional walk that ignores predicates.
    """
    n = df.count()
    want = max(1, math.ceil(min(1.0, ratio) * n))
    lists = lists if lists is not None else position_lists(df, attrs, n)
    if most_share < 1:
        lists = selective(lists, n, most_share)
    lists = lists.persist()
    every = df.select(F.col(TID).alias("tid"))
    # Start vertices by hash rank: tuple ids ordered by their hash, without numbering all rows in one task.
    walkers = max(1, math.ceil(WALK_BATCH * want))
    visited = None
    first = 0
    while True:
        part = _walk_batch(df, every, lists, store, attrs, rounds, first, walkers, n, length, stop, seed, choice, edges)
        visited = part if visited is None else visited.unionByName(part)
        cut_, least = cut_at(visited, want, 1 + walkers // BUCKET_WALKS)
        if least >= want or first + walkers >= n:  # every tuple has begun a walk, so the round holds all of them
            return cut_
        first += walkers
        walkers *= 2


def _walk_batch(df, every, lists, store, attrs, rounds, first, walkers, n, length, stop, seed, choice, edges) -> DataFrame:
    spark = df.sparkSession
    start = spark.range(rounds).select(F.col("id").cast("int").alias("round")).crossJoin(every)  # a hashed order of the tuples for each round
    mark = hex_share(F.lit(seed), F.lit("start"), F.col("round"), F.col("tid"))
    lo, hi = first / max(1, n), (first + walkers) / n if first + walkers < n else 2.0
    front = start.withColumn("m", mark).filter((F.col("m") >= lo) & (F.col("m") < hi)).select("round", F.col("m").alias("walk"), F.lit(0).alias("step"), "tid")
    front = cut(front)
    steps = [front]
    degree = lists.select("attr", "value", "tid", "pos", "size")
    for step in range(1, length + 1):
        key = [F.lit(seed), F.col("round"), F.col("walk"), F.lit(step)]
        going = front.filter(hex_share(*key, F.lit("stop")) >= stop)
        if edges == "any":
            nxt = going.withColumn("want", (F.floor(hex_share(*key) * n)).cast("long"))
            order = number_rows(every.withColumnRenamed("tid", "t")).select(F.col(TID).alias("want"), F.col("t").alias("tid"))
            front = cut(nxt.drop("tid").join(order, "want").select("round", "walk", F.lit(step).alias("step"), "tid"))
            steps.append(front)
            continue
        moved = advance(going, degree, step, seed, store, choice)
        front = cut(moved.select("round", "walk", F.lit(step).alias("step"), "tid"))  # few rows; plans stay short
        steps.append(front)
    out = steps[0]
    for s in steps[1:]:
        out = out.unionByName(s)
    return out


def advance(going: DataFrame, degree: DataFrame, step: int, seed: int = 42, store: DataFrame | None = None, choice: str = "edge") -> DataFrame:
    """(round, walk, from, tid) of the walks (round, walk, tid) after one more step; those without a neighbour end."""
    key = [F.lit(seed), F.col("round"), F.col("walk"), F.lit(step)]
    options = going.join(degree, "tid").select("round", "walk", "tid", "attr", "value", "pos", F.col("size") - 1).withColumnRenamed("(size - 1)", "deg")
    if store is not None:
        linked = store.select(F.col("ltid").alias("tid"), F.lit("~model").alias("attr"), F.col("rtid").cast("string").alias("value"), F.lit(0).alias("pos"), F.lit(1).alias("deg"))
        options = options.unionByName(going.join(linked, "tid").select("round", "walk", "tid", "attr", "value", "pos", "deg"))
    walker = Window.partitionBy("round", "walk").orderBy("attr", "value")
    spread = options.withColumn("upto", F.sum("deg").over(walker)).withColumn("all", F.sum("deg").over(Window.partitionBy("round", "walk")))
    pick = F.floor(hex_share(*key) * F.col("all"))
    chosen = spread.withColumn("pick", pick).filter((F.col("pick") < F.col("upto")) & (F.col("pick") >= F.col("upto") - F.col("deg")))
    inner = (F.col("pick") - (F.col("upto") - F.col("deg")) + 1).cast("int")
    chosen = chosen.withColumn("want", F.when(inner >= F.col("pos"), inner + 1).otherwise(inner).cast("int"))
    moved = chosen.filter("attr <> '~model'").select("round", "walk", F.col("tid").alias("from"), "attr", "value", F.col("want").alias("pos")).join(degree.select("attr", "value", "pos", F.col("tid").alias("to")), ["attr", "value", "pos"]).select("round", "walk", "from", F.col("to").alias("tid"))
    if store is not None:
        by_model = chosen.filter("attr = '~model'").select("round", "walk", F.col("tid").alias("from"), F.col("value").alias("text"))
        ids = store.select(F.col("rtid").cast("string").alias("text"), F.col("rtid").alias("tid")).distinct()
        moved = moved.unionByName(by_model.join(ids, "text").select("round", "walk", "from", "tid"))
    if choice == "uniform":
        a, b = degree.select(F.col("tid").alias("from"), "attr", "value"), degree.select("tid", "attr", "value")
        shared = moved.join(a, "from").join(b, ["tid", "attr", "value"]).groupBy("round", "walk", "from", "tid").agg(F.count("*").alias("ways"))
        stay = hex_share(*key, F.lit("accept")) * F.col("ways") >= 1
        moved = shared.select("round", "walk", F.when(stay, F.col("from")).otherwise(F.col("tid")).alias("tid"))
    return moved


def neighbourhood(start: DataFrame, lists: DataFrame, hops: int, max_degree: int | None = None, seed: int = 42) -> DataFrame:
    """(round, walk, step, tid): the start tuples (round, walk, tid) and all within ``hops`` hops, with the first hop that
    reaches them."""
    front = cut(start.select("round", "walk", F.lit(0).alias("step"), "tid"))
    seen = front
    for hop in range(1, hops + 1):
        at = front.join(lists, "tid").select("round", "walk", "attr", "value").distinct()
        near = at.join(lists, ["attr", "value"])
        if max_degree:
            near = near.filter(F.pmod(F.xxhash64("tid", F.lit(seed)), F.col("size")) < max_degree)
        front = near.select("round", "walk", F.lit(hop).alias("step"), "tid").distinct().join(seen.select("round", "walk", "tid"), ["round", "walk", "tid"], "left_anti")
        front = cut(front.select("round", "walk", "step", "tid"))
        seen = seen.unionByName(front)
    return seen


def reach(start: DataFrame, lists: DataFrame, hops: int) -> DataFrame:
    """(round, walk, step, tid): the rows of ``neighbourhood`` without its ``max_degree``, where they are far more than can be
    shuffled or kept on disk.

    A tuple is reached one hop after the first of its values was met, so hops go from value to value: only walks and values
    are paired. Blocks of walks, with the values they met, then meet blocks of tuples, and each task lists the tuples of its
    walks once, so pairs of a walk and a tuple go straight to the result.
    """
    start = cut(start.select("round", "walk", "tid").distinct())
    own = start.select("round", "walk", F.lit(0).alias("step"), "tid")
    if hops < 1:
        return own
    lists = lists.select("attr", "value", "tid").persist()
    values = cut(lists.select("attr", "value").distinct().withColumn("v", F.monotonically_increasing_id()))
    entries = cut(lists.join(values, ["attr", "value"]).select("tid", "v"))
    lists.unpersist()
    met = start.join(entries, "tid").select("round", "walk", "v").distinct().withColumn("step", F.lit(1))
    if hops > 1:
        part = F.pmod(F.xxhash64("w"), F.lit(VALUE_PARTS)).cast("int")  # else a frequent value's walks and neighbours meet in one task
        beside = cut(entries.join(entries.select("tid", F.col("v").alias("w")), "tid").filter("v <> w").select("v", "w").distinct().withColumn("part", part))
        front = met = cut(met)
        for hop in range(2, hops + 1):
            ways = front.drop("step").withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(VALUE_PARTS - 1))))
            front = ways.join(beside, ["v", "part"]).select("round", "walk", F.col("w").alias("v"))
            if hop < hops:  # the last values are told apart where their tuples are listed
                front = cut(front.distinct().join(met, ["round", "walk", "v"], "left_anti"))
            front = front.withColumn("step", F.lit(hop))
            met = met.unionByName(front)
    walk_blocks = max(1, -(-start.select("round", "walk").distinct().count() // BLOCK_WALKS))
    blocks = max(1, -(-entries.count() // BLOCK_ENTRIES))
    of_walk = F.pmod(F.xxhash64("round", "walk"), F.lit(walk_blocks)).cast("int")
    of_tid = F.pmod(F.xxhash64("tid"), F.lit(blocks)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    null = lambda like, c: F.lit(None).cast(dict(like.dtypes)[c]).alias(c)
    # Tuples come first in a block (kind 0), then walk after walk with its values and its start tuples.
    items = entries.select(every(walk_blocks).alias("i"), of_tid.alias("j"), F.lit(0).alias("kind"), null(start, "round"), null(start, "walk"), F.lit(0).alias("step"), "v", "tid")
    items = items.unionByName(met.select(of_walk.alias("i"), every(blocks).alias("j"), F.lit(1).alias("kind"), "round", "walk", "step", "v", null(entries, "tid")))
    items = items.unionByName(own.select(of_walk.alias("i"), of_tid.alias("j"), F.lit(1).alias("kind"), "round", "walk", "step", null(entries, "v"), "tid"))
    items = items.select((F.col("i") * blocks + F.col("j")).alias("block"), "kind", "round", "walk", "step", "v", "tid")
    items = items.repartitionById(walk_blocks * blocks, F.col("block")).sortWithinPartitions("block", "kind", "round", "walk")
    kinds = dict(own.dtypes)
    got = items.mapInArrow(_reached, f"round {kinds['round']}, walk {kinds['walk']}, step int, tids array<{kinds['tid']}>")
    return own.unionByName(got.select("round", "walk", "step", F.explode("tids").alias("tid")))


def _reached(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """For sorted blocks of ``reach``: the tuples that each walk reaches, one list a step, without its start tuples."""
    tuples, table, at, held, out, full = [], None, None, [], [], 0

    def flush() -> pa.RecordBatch:
        rounds, walks, steps, tids = zip(*out)
        offsets = np.concatenate([[0], np.cumsum([len(x) for x in tids])]).astype(np.int32)
        lists = pa.ListArray.from_arrays(pa.array(offsets), pa.concat_arrays(tids))
        return pa.RecordBatch.from_arrays([pa.array(rounds, kinds[0]), pa.array(walks, kinds[1]), pa.array(steps, pa.int32()), lists], names=["round", "walk", "step", "tids"])

    for batch in batches:
        kinds = batch.schema.field("round").type, batch.schema.field("walk").type
        if not batch.num_rows:
            continue
        fresh = np.zeros(batch.num_rows, bool)  # a block, its walks, or another walk begins
        for c in ("block", "kind", "round", "walk"):
            x = batch.column(c).dictionary_encode(null_encoding="encode").indices.to_numpy()
            fresh[1:] |= x[1:] != x[:-1]
        begins = np.flatnonzero(fresh).tolist()
        for lo, hi in zip([0, *begins], [*begins, batch.num_rows]):
            key = tuple(batch.column(c)[lo].as_py() for c in ("block", "kind", "round", "walk"))
            part = batch.slice(lo, hi - lo)
            if key != at:
                if held:
                    found = _one_walk(table, held)
                    out += [(at[2], at[3], *x) for x in found]
                    full += sum(len(x[1]) for x in found)
                    held = []
                if at is None or key[0] != at[0]:
                    tuples, table = [], None
                if full >= BATCH_TUPLES:
                    yield flush()
                    out, full = [], 0
                at = key
            if not key[1]:
                tuples.append(part)
                continue
            if table is None:
                table, tuples = _Block(tuples), []
            held.append(part)
    if held:
        out += [(at[2], at[3], *x) for x in _one_walk(table, held)]
    if out:
        yield flush()


class _Block:
    """Tuples and values of a block by number, each tuple's values and each value's tuples."""

    def __init__(self, parts: list[pa.RecordBatch]):
        tids = pa.chunked_array([p.column("tid") for p in parts]) if parts else pa.chunked_array([pa.array([], pa.int64())])
        coded = tids.combine_chunks().dictionary_encode()
        t, self.tids = coded.indices.to_numpy().astype(np.int64), coded.dictionary
        self.number = None
        self.values, v = np.unique(np.concatenate([p.column("v").to_numpy() for p in parts]) if parts else np.zeros(0, np.int64), return_inverse=True)
        n, m = len(self.tids), len(self.values)
        order = np.argsort(v, kind="stable")
        self.members, self.sizes = t[order], np.bincount(v, minlength=m)
        self.offsets = np.cumsum(self.sizes) - self.sizes
        order = np.argsort(t, kind="stable")
        each = np.bincount(t, minlength=n)
        self.own = np.full((int(each.max(initial=0)), n), m, np.int64)  # the number m stands for no value
        self.own[np.arange(len(t)) - np.repeat(np.cumsum(each) - each, each), t[order]] = v[order]
        self.hop = np.full(m + 1, NEVER, np.int32)
        self.near = np.zeros(n, bool)

    def numbers(self, tids: list) -> list[int]:
        if self.number is None:
            self.number = {x: i for i, x in enumerate(self.tids.to_pylist())}
        return [self.number[x] for x in tids if x in self.number]


def _one_walk(table: _Block, parts: list[pa.RecordBatch]) -> list[tuple[int, pa.Array]]:
    """(step, tuples) of one walk in a block."""
    rows = pa.Table.from_batches(parts).combine_chunks()
    starts = table.numbers(rows.column("tid").drop_null().to_pylist())
    met = rows.filter(rows.column("v").is_valid())
    values, steps = met.column("v").to_numpy(), met.column("step").to_numpy()
    at = np.searchsorted(table.values, values)
    here = at < len(table.values)
    here[here] = table.values[at[here]] == values[here]
    at, steps = at[here], steps[here]
    for step in np.unique(steps)[::-1]:  # a value's first hop is written last
        table.hop[at[steps == step]] = step
    at = np.unique(at)
    sizes = table.sizes[at]
    places = np.repeat(table.offsets[at] - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())
    table.near[table.members[places]] = True
    table.near[starts] = False
    near = np.flatnonzero(table.near)
    table.near[near] = False
    first = np.full(len(near), NEVER, np.int32)
    for own in table.own:
        np.minimum(first, table.hop[own[near]], out=first)
    table.hop[at] = NEVER
    found = [(int(step), near[first == step]) for step in np.unique(steps)]
    return [(step, table.tids.take(pa.array(x))) for step, x in found if len(x)]


def cut_at(visited: DataFrame, want: int, buckets: int = 1) -> tuple[DataFrame, int]:
    """(round, tid) of the walks, in order, up to the one with which a round reaches ``want`` tuples; and the least size reached.

    New tuples are counted by walk (not by visit). Walks with numbers in [0, 1) fall into ``buckets``; their sums tell in
    which one a round reaches its size, and only that one's walks are summed up one by one.
    """
    once = visited.groupBy("round", "tid").agg(F.min(F.struct("walk", "step")).alias("at"))
    by_walk = once.groupBy("round", F.col("at.walk").alias("walk")).agg(F.count("*").alias("new"))
    bucket = F.floor(F.col("walk") * buckets) if buckets > 1 else F.lit(0).cast("long")
    by_walk = cut(by_walk.withColumn("bucket", bucket))
    run = Window.partitionBy("round").orderBy("bucket")
    sums = by_walk.groupBy("round", "bucket").agg(F.sum("new").alias("all")).withColumn("earlier", F.sum("all").over(run) - F.col("all"))
    at = cut(sums.filter(F.col("earlier") < want).groupBy("round").agg(F.max(F.struct("bucket", "earlier")).alias("x")).select("round", "x.bucket", "x.earlier"))
    inside = by_walk.join(F.broadcast(at), ["round", "bucket"])  # a row a round
    ends = inside.withColumn("before", F.col("earlier") + F.sum("new").over(Window.partitionBy("round").orderBy("walk")) - F.col("new"))
    last = cut(ends.filter(F.col("before") < want).groupBy("round").agg(F.max("walk").alias("last"), F.max(F.col("before") + F.col("new")).alias("reached")))
    kept = once.join(F.broadcast(last), "round").filter(F.col("at.walk") <= F.col("last")).select("round", "tid")
    least = last.agg(F.min("reached")).first()[0] or 0
    return kept, int(least)


def bfs_sample(df: DataFrame, attrs: Sequence[str], ratio: float, *, length: int = 2, seed: int = 42, rounds: int = 1, lists: DataFrame | None = None, max_degree: int | None = None, pairs_a_batch: int = 8) -> DataFrame:
    """(round, tid): random pairs of tuples with all that lies within ``length`` - 1 hops, pair after pair, until ``ratio`` is reached.

    ``max_degree`` keeps that many hashed neighbours of a group, where groups are so large that a hop reaches all.
    """
    n = df.count()
    want = max(1, math.ceil(min(1.0, ratio) * n))
    lists = (lists if lists is not None else position_lists(df, attrs, n)).persist()
    pairs = pairs_a_batch
    while True:
        starts = df.select(F.col(TID).alias("tid")).crossJoin(df.sparkSession.range(rounds).select(F.col("id").cast("int").alias("round")))
        ranked = starts.withColumn("m", hex_share(F.lit(seed), F.lit("pair"), F.col("round"), F.col("tid")))
        chosen = ranked.filter(F.col("m") < min(1.0, 4 * pairs / n + 1e-9)).withColumn("rank", F.row_number().over(Window.partitionBy("round").orderBy("m", "tid")) - 1).filter(F.col("rank") < 2 * pairs)
        start = chosen.select("round", F.floor(F.col("rank") / 2).cast("double").alias("walk"), "tid")
        seen = neighbourhood(start, lists, length - 1, max_degree, seed)
        kept, least = cut_at(seen, want)
        if least >= want or 2 * pairs >= n:
            return kept
        pairs *= 4


def restore(df: DataFrame, sample: DataFrame) -> DataFrame:
    """The sampled tuples of a relation, one row for each round that holds them."""
    return df.join(sample.withColumnRenamed("tid", TID), TID)


# --------------------------------------------------------------------------------------
# Planning


@dataclass(frozen=True)
class RoundPlan:
    """Rounds, and support and confidence thresholds on a sample."""

    k: int
    sigma: int
    delta: float
    capped: bool
    success: float


def sample_sigma(r: float, beta: float, sigma: float, slope: float) -> int:
    """Least support on a sample of ratio r that stands for ``sigma`` on all data."""
    return math.ceil(round(sigma * r * r * beta ** (1 / slope) + 1, 9))


def sample_delta(delta: float, eps: float) -> float:
    return delta * (1 - eps / 4) / (1 + eps / 4)


def expected_support(r: float, beta: float, sigma: float, slope: float) -> float:
    """Expected support of a rule at the threshold within a sample."""
    return r * r * sigma * beta ** (1 + 1 / slope)


def plan_rounds(r: float, beta: float, sigma: float, eps: float = 0.1, slope: float = 0.2, delta: float = 0.9, max_rounds: int = 8) -> RoundPlan:
    """Rounds for recall ``beta`` with probability 1 - ``eps``, by a tail estimate of a round's success.

    This is a planning estimate: k is not monotone in beta (thresholds are whole numbers), so it is clamped to
    1..``max_rounds`` and ``capped`` tells when.
    """
    low = sample_sigma(r, beta, sigma, slope)
    gap = low - sigma * r * r * beta ** (1 / slope)
    success = math.exp(-(beta ** (1 - 1 / slope)) * gap * gap / (3 * sigma * r * r))
    k = 1 if success >= 1 else math.ceil(round(math.log(eps) / math.log1p(-success), 9)) if success > 0 else max_rounds + 1
    return RoundPlan(max(1, min(k, max_rounds)), low, sample_delta(delta, eps), k > max_rounds, success)


def contributes(pairs: DataFrame, df: DataFrame, body: Sequence[str], head: str) -> DataFrame:
    """The pairs (ltid, rtid) that support ``body -> head``: both tuples agree on the body's attributes and the head's."""
    keep = [*body, head]
    a = df.select(F.col(TID).alias("ltid"), *[F.col(c).alias(f"l_{c}") for c in keep])
    b = df.select(F.col(TID).alias("rtid"), *[F.col(c).alias(f"r_{c}") for c in keep])
    met = pairs.select("ltid", "rtid").join(a, "ltid").join(b, "rtid")
    for c in keep:
        met = met.filter(F.col(f"l_{c}") == F.col(f"r_{c}"))
    return met.select("ltid", "rtid").distinct()


def contributions(pairs: DataFrame) -> DataFrame:
    """(contrib, tuples): how many tuples take part in how many pairs; ``pairs`` has ltid."""
    return pairs.groupBy("ltid").agg(F.count("*").alias("contrib")).groupBy("contrib").agg(F.count("*").alias("tuples"))


def estimate_power_law(histogram: list[tuple[int, int]]) -> tuple[float, int, int, float]:
    """Exponent, smallest and largest contribution, and the fraction (largest / smallest) ** -exponent, by least squares on logs."""
    pts = sorted((c, n) for c, n in histogram if c > 0 and n > 0)
    lo, hi = pts[0][0], pts[-1][0]
    if len(pts) < 2:
        return 0.0, lo, hi, 1.0
    xs, ys = [math.log(c) for c, _ in pts], [math.log(n) for _, n in pts]
    mx, my = sum(xs) / len(xs), sum(ys) / len(ys)
    slope = -sum((x - mx) * (y - my) for x, y in zip(xs, ys)) / sum((x - mx) ** 2 for x in xs)
    return slope, lo, hi, (hi / lo) ** -slope


def uniform_size(n: int, eps: float, fail: float, method: str = "chernoff", rules: int = 1, p: float = 0.5) -> int:
    """Uniform sample sizes for an absolute error ``eps`` with failure probability ``fail`` over ``rules`` rules."""
    if method == "chernoff":
        need = math.log(2 * rules / fail) / (2 * eps * eps)
    elif method == "chebyshev":
        need = rules * p * (1 - p) / (fail * eps * eps)
    elif method == "clt":
        from statistics import NormalDist

        need = NormalDist().inv_cdf(1 - fail / (2 * rules)) ** 2 * p * (1 - p) / (eps * eps)
    else:
        raise ValueError(method)
    return min(n, math.ceil(need))
