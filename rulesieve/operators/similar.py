"""All pairs of texts whose token Jaccard reaches a threshold, without moving texts to pairs.

Each distinct text is cut once to 64-bit hashes of its tokens. Tokens have one order: those outside a table of the most
frequent ones first, then by frequency (any order is complete; rare tokens first make few candidates). Two similar texts
share one of their first n - ceil(threshold n) + 1 tokens, so these are met token by token, and a pair goes on only if
sizes and places leave room for enough shared tokens and if the texts' parity bitmaps differ in few enough bits (each
token in one text alone flips one bit, so more differing bits than that many tokens prove a pair unlike). What is left is
counted exactly, by pairs of blocks of texts, so that a text travels to a block once and not to each of its pairs.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.catalog import TID
from .apply import cut

#: Tokens whose frequency is told apart; the order of the others is by hash.
FREQUENT = 200_000
#: 64-bit words of all bitmaps together, and hashes of one block of texts.
BITMAP_WORDS, BLOCK_HASHES = 10_000_000, 4_000_000
#: Ids that are sent to all tasks instead of shuffling what they choose.
BROADCAST_ROWS = 1_000_000
#: Pairs, and words of their bitmaps, held at once.
PAIRS, WORDS = 1_000_000, 4_000_000


def token_sets(values: DataFrame, text: str, within: tuple[str, ...]) -> DataFrame:
    """(id, key, n, hashes) of the distinct texts (of each ``within``); tokens of different ``within`` are different."""
    some = values.filter(F.col(text).isNotNull())
    for w in within:
        some = some.filter(F.col(w).isNotNull())
    names = [f"__w{i}" for i in range(len(within))]
    one = some.select(TID, F.md5(F.col(text)).alias("key"), *[F.col(w).alias(n) for w, n in zip(within, names)], F.col(text).alias("__text"))
    chosen = one.groupBy("key", *names).agg(F.min(TID).alias(TID)).select(TID).persist()  # texts themselves are not shuffled
    n = chosen.count()
    hashes = F.transform(F.array_distinct(F.split(F.lower("__text"), " ")), lambda x: F.xxhash64(x, *names))
    rows = one.join(F.broadcast(chosen) if n <= BROADCAST_ROWS else chosen, TID, "left_semi").select("key", hashes.alias("hashes"), *names)
    for seed in range(9):  # ids are hashes; if two meet, they are drawn again
        sets = rows.select(F.xxhash64(F.lit(seed), "key", *names).alias("id"), "key", F.size("hashes").alias("n"), "hashes").persist()
        if sets.agg(F.count_distinct("id").alias("n")).first().n == n:
            return sets
        sets.unpersist()
    raise RuntimeError("no seed tells all texts apart")


def _flat(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """ids, numbers of tokens and all hashes of (id, hashes)."""
    lists = batch.column("hashes")
    return batch.column("id").to_numpy(zero_copy_only=False), np.diff(lists.offsets.to_numpy()), lists.flatten().to_numpy(zero_copy_only=False)


def _level(n: np.ndarray, bits: float) -> np.ndarray:
    """Log2 of the 64-bit words of a text's bitmap: about ``bits`` bits a token."""
    return np.ceil(np.log2(np.maximum(1.0, n * bits / 64))).astype(np.int64)


def bitmaps(sets: DataFrame, bits: float) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """ids in order, log2 sizes, starts and words of all texts' parity bitmaps."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, n, hashes = _flat(batch)
            words = 1 << _level(n, bits)
            start = np.concatenate([[0], np.cumsum(words)])
            h = hashes.view(np.uint64)
            at = np.repeat(start[:-1], n) + ((h >> np.uint64(6)) & np.repeat((words - 1).astype(np.uint64), n)).astype(np.int64)
            out = np.zeros(start[-1], np.uint64)
            np.bitwise_xor.at(out, at, np.uint64(1) << (h & np.uint64(63)))
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array([out[a:b].tobytes() for a, b in zip(start, start[1:])], pa.binary())], names=["id", "words"])

    got = sets.select("id", "hashes").mapInArrow(run, "id long, words binary").toArrow()
    ids = got.column("id").to_numpy()
    order = np.argsort(ids)
    kept = got.column("words").to_pylist()
    words = np.frombuffer(b"".join(kept[i] for i in order), np.uint64)
    sizes = np.array([len(kept[i]) // 8 for i in order], np.int64)
    return ids[order], np.log2(np.maximum(1, sizes)).astype(np.int64), np.concatenate([[0], np.cumsum(sizes)])[:-1].astype(np.int64), words


def _near(a: np.ndarray, b: np.ndarray, most: np.ndarray, maps) -> np.ndarray:
    """Which pairs' bitmaps differ in at most ``most`` bits; the larger bitmap is folded to the smaller one's size."""
    ids, levels, starts, words = maps
    a, b = np.searchsorted(ids, a), np.searchsorted(ids, b)
    swap = levels[a] > levels[b]
    a, b = np.where(swap, b, a), np.where(swap, a, b)
    out = np.zeros(len(a), bool)
    kinds = levels[a] * 64 + levels[b]
    for kind in np.unique(kinds):
        la, lb = int(kind) // 64, int(kind) % 64
        at = np.flatnonzero(kinds == kind)
        step = max(1, WORDS >> lb)
        for i in range(0, len(at), step):
            own = at[i : i + step]
            x = words[starts[a[own]][:, None] + np.arange(1 << la)]
            y = words[starts[b[own]][:, None] + np.arange(1 << lb)]
            y = np.bitwise_xor.reduce(y.reshape(len(own), 1 << (lb - la), 1 << la), axis=1)
            out[own] = np.bitwise_count(x ^ y).sum(axis=1, dtype=np.int64) <= most[own]
    return out


def _met(t: np.ndarray, ids: np.ndarray, n: np.ndarray, left: np.ndarray, threshold: float) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Pairs (a, b, tokens of both) of postings of one token that leave room for enough shared tokens; sorted by (t, n)."""
    live = np.arange(len(t))
    held, size = [], 0
    d = 1
    while len(live):
        live = live[live + d < len(t)]
        live = live[(t[live] == t[live + d]) & (n[live] >= n[live + d] * threshold - 1e-9)]
        both = n[live] + n[live + d]
        ok = live[1 + np.minimum(left[live], left[live + d]) >= both * (threshold / (1 + threshold)) - 1e-9]
        ok = ok[ids[ok] != ids[ok + d]]  # two tokens of one text may have one half of a hash
        held.append((ids[ok], ids[ok + d], n[ok] + n[ok + d]))
        size += len(ok)
        if size >= PAIRS:
            yield tuple(map(np.concatenate, zip(*held)))
            held, size = [], 0
        d += 1
    if held:
        yield tuple(map(np.concatenate, zip(*held)))


def _overlaps(ids: np.ndarray, n: np.ndarray, hashes: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Shared tokens of pairs of ids."""
    start = np.concatenate([[0], np.cumsum(n)])
    place = {x: i for i, x in enumerate(ids.tolist())}
    shared = np.empty(len(a), np.int64)
    by = np.lexsort((b, a))
    last, own = None, None
    for i in by.tolist():
        x, y = place[int(a[i])], place[int(b[i])]
        if x != last:
            last, own = x, np.sort(hashes[start[x] : start[x + 1]])
        other = hashes[start[y] : start[y + 1]]
        at = np.minimum(np.searchsorted(own, other), len(own) - 1)
        shared[i] = np.count_nonzero(own[at] == other)
    return shared


def similar_texts(values: DataFrame, text: str, threshold: float, within: tuple[str, ...] = ()) -> DataFrame:
    """(lkey, rkey, score) of the ordered pairs of distinct texts with token Jaccard of at least ``threshold`` (above zero),
    a text with itself included; keys are md5. With ``within`` only texts that occur with equal values of those columns."""
    spark = values.sparkSession
    sets = token_sets(values, text, within)
    size = sets.agg(F.count("*").alias("texts"), F.sum("n").alias("hashes")).first()
    total = int(size.hashes or 0)
    often = sets.select(F.explode("hashes").alias("t")).groupBy("t").agg(F.count("*").alias("f")).filter("f > 1").orderBy(F.desc("f"), "t").limit(FREQUENT).toArrow()
    t, f = often.column("t").to_numpy(), often.column("f").to_numpy()
    by = np.argsort(t)
    bits = 4.0
    while bits > 0.01 and total * bits * 1.5 / 64 + size.texts > BITMAP_WORDS:
        bits /= 2
    shared = spark.sparkContext.broadcast((t[by], f[by], bitmaps(sets, bits)))

    def first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, often_, _ = shared.value
        for batch in batches:
            ids, n, h = _flat(batch)
            row = np.repeat(np.arange(len(n)), n)
            rank = np.zeros(len(h), np.int64)
            if len(known):
                at = np.minimum(np.searchsorted(known, h), len(known) - 1)
                rank = np.where(known[at] == h, often_[at], 0)
            order = np.lexsort((h, rank, row))
            place = np.arange(len(h)) - np.repeat(np.cumsum(n) - n, n)
            keep = place < (n - np.ceil(n * threshold - 1e-9) + 1)[row]
            yield pa.RecordBatch.from_arrays([pa.array(h[order][keep].astype(np.int32)), pa.array(ids[row][keep]), pa.array(n[row][keep].astype(np.int32)), pa.array((n[row] - place - 1)[keep].astype(np.int32))], names=["t", "id", "n", "left"])  # half a hash makes a few more candidates

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        maps = shared.value[2]

        def pairs(cols: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
            for a, b, both in _met(*cols, threshold):
                x, y = np.minimum(a, b), np.maximum(a, b)
                order = np.lexsort((y, x))
                x, y, both = x[order], y[order], both[order]
                new = np.concatenate([[True], (x[1:] != x[:-1]) | (y[1:] != y[:-1])])[: len(x)]
                x, y, both = x[new], y[new], both[new]
                ok = _near(x, y, both * ((1 - threshold) / (1 + threshold)) + 1e-9, maps)
                yield pa.RecordBatch.from_arrays([pa.array(x[ok]), pa.array(y[ok])], names=["a", "b"])

        held: list[list[np.ndarray]] = []
        for batch in batches:  # sorted by (t, n); the last token of a batch may go on in the next one
            cols = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
            if not len(cols[0]):
                continue
            whole = int(np.searchsorted(cols[0], cols[0][-1]))
            if held and whole:
                yield from pairs([np.concatenate(x) for x in zip(*held, [c[:whole] for c in cols])])
                held = []
            elif whole:
                yield from pairs([c[:whole] for c in cols])
            elif held and held[-1][0][0] != cols[0][0]:
                yield from pairs([np.concatenate(x) for x in zip(*held)])
                held = []
            held.append([c[whole:] for c in cols])
        if held:
            yield from pairs([np.concatenate(x) for x in zip(*held)])

    postings = sets.select("id", "hashes").mapInArrow(first, "t int, id long, n int, left int").repartition("t").sortWithinPartitions("t", "n")
    likely = cut(postings.mapInArrow(meet, "a long, b long").distinct())
    involved = likely.select(F.col("a").alias("id")).unionByName(likely.select(F.col("b").alias("id"))).distinct().persist()
    known = F.broadcast(involved) if involved.count() <= BROADCAST_ROWS else involved
    blocks = max(1, -(-total // BLOCK_HASHES))
    block = lambda c: F.pmod(F.xxhash64(c), F.lit(blocks)).cast("int")
    asked = likely.select("a", "b", F.least(block("a"), block("b")).alias("i"), F.greatest(block("a"), block("b")).alias("j"))
    needed = asked.select(F.col("a").alias("id"), "i", "j").unionByName(asked.select(F.col("b").alias("id"), "i", "j")).distinct()
    texts = sets.join(known, "id", "left_semi").join(needed, "id").select(F.col("i").alias("ti"), F.col("j").alias("tj"), "id", "hashes")

    def count(key, asked_: pa.Table, texts_: pa.Table) -> pa.Table:
        batch = texts_.combine_chunks()
        a, b = asked_.column("a").to_numpy(), asked_.column("b").to_numpy()
        parts = [_flat(x) for x in batch.to_batches()]
        ids, n, hashes = (np.concatenate(x) for x in zip(*parts)) if parts else (np.zeros(0, np.int64),) * 3
        size_of = dict(zip(ids.tolist(), n.tolist()))
        o = _overlaps(ids, n, hashes, a, b)
        both = np.array([size_of[x] + size_of[y] for x, y in zip(a.tolist(), b.tolist())], np.int64)
        score = o / np.maximum(1, both - o)
        ok = score >= threshold
        return pa.table({"a": a[ok], "b": b[ok], "score": score[ok]})

    got = asked.groupBy("i", "j").cogroup(texts.groupBy("ti", "tj")).applyInArrow(count, "a long, b long, score double")
    names = sets.select("id", "key")
    one = got.join(names.select(F.col("id").alias("a"), F.col("key").alias("lkey")), "a").join(names.select(F.col("id").alias("b"), F.col("key").alias("rkey")), "b").select("lkey", "rkey", "score")
    other = one.select(F.col("rkey").alias("lkey"), F.col("lkey").alias("rkey"), "score")
    own = sets.select(F.col("key").alias("lkey"), F.col("key").alias("rkey"), F.lit(1.0).alias("score"))
    return one.unionByName(other).unionByName(own).distinct()
