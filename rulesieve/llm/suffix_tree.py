"""Language-model scores from a probabilistic suffix tree over bytes, beside a word unigram base.

The tree holds contexts of up to ``DEPTH`` bytes of lower-cased text. A context stays when it occurs ``MIN_COUNT``
times and its next-byte distribution diverges from that of its suffix by more than chance explains; neither bound
depends on the corpus, so the tree grows with it. Distributions are smoothed towards the suffix's, the root's towards
the uniform one. A text is scored by the longest retained suffix at each byte, its end included, so the probabilities
of all texts sum to one.

The tree is never in one place. Documents fall into blocks of about ``BLOCK`` bytes, and a block's distinct byte
n-grams go to shards by the last two bytes of their context, so that a shard has all contexts of two and more bytes
that it needs, and only the counts of byte pairs (65,536 at most) are held by all. A shard adds up the blocks' counts,
tests and smooths its contexts, and sends each block the log-probabilities of its n-grams; the block's texts add them.

Defined cases: null texts count as empty, and an empty text is its end alone; rows are scored one by one, so equal
doc_ids give rows of their own; a null doc_id belongs to the training rows by the crc32 of the empty text; other
columns are ignored; without training rows N and V are zero and the tree is uniform; an empty table gives no rows.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import chunked, crc_mod, cut, text_bytes
from .pieces import at_most

DEPTH = 6
MIN_COUNT = 2
#: Divergence test: the log-likelihood gain over the suffix that each next symbol of a context must be worth.
GAIN = 3.0
#: Weight of the suffix's distribution in smoothing, in counts.
PULL = 4.0
#: Most frequent training words that every worker holds; the others meet their documents in a join.
HEAD = 100_000
WIDTH = 256
#: Bytes of text in a block, on average, and in a chunk, whose n-grams are sorted at once.
BLOCK = 16_000_000
CHUNK = 2_000_000
BEGIN_END, PAD = 0xFF, 0xFE  # bytes that no UTF-8 text has

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def _framed(col: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bytes of the texts with padding, begin and end marks; first and past-the-last scored position of each text."""
    raw, off = text_bytes(col)
    n, size = len(off) - 1, np.diff(off)
    shift = np.arange(n) * (DEPTH + 1) + DEPTH
    buf = np.full(len(raw) + n * (DEPTH + 1), PAD, np.uint8)
    buf[np.arange(len(raw)) + np.repeat(shift, size)] = _LOWER[raw]
    first = off[:-1] + shift
    last = off[1:] + shift + 1
    buf[first - 1] = BEGIN_END
    buf[last - 1] = BEGIN_END
    return buf, first, last


def _grams(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The n-gram (DEPTH bytes and the next one) that ends in each byte or end of the texts, and how many each text has."""
    buf, first, last = _framed(col)
    scored = np.zeros(len(buf) + 1, np.int8)
    np.add.at(scored, first, 1)
    np.add.at(scored, last, -1)
    at = np.flatnonzero(np.cumsum(scored[:-1], dtype=np.int8) > 0)
    g = np.zeros(len(at), np.int64)
    for k in range(DEPTH, -1, -1):
        g = (g << 8) | buf[at - k]
    return g, last - first


def _added(keys: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct keys, and the sum of the counts of each."""
    k, c = np.concatenate(keys), np.concatenate(counts)
    if not len(k):
        return k, c
    order = np.argsort(k, kind="stable")
    k, c = k[order], c[order]
    at = np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1]]))
    return k[at], np.add.reduceat(c, at)


def _shard_order(keys: np.ndarray, shards: int) -> tuple[np.ndarray, np.ndarray]:
    """The order that brings sorted n-grams together by shard, and where each shard's begin and end."""
    shard = ((keys >> 8) & 0xFFFF) * 40503 % 65521 % shards
    order = np.argsort(shard, kind="stable")
    return order, np.searchsorted(shard[order], np.arange(shards + 1))


def _pack(values: np.ndarray) -> bytes:
    return pa.compress(np.ascontiguousarray(values.view(np.uint8).reshape(len(values), -1).T).tobytes(), codec="zstd", asbytes=True)


def _unpack(data: bytes, n: int, kind: type = np.int64) -> np.ndarray:
    width = np.dtype(kind).itemsize
    raw = np.frombuffer(pa.decompress(data, decompressed_size=width * n, codec="zstd"), np.uint8)
    return np.ascontiguousarray(raw.reshape(width, n).T).view(kind).ravel()


def _by_block(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[pa.RecordBatch]]]:
    """The rows of each value of the first column, by which the batches are sorted."""
    now, own = None, []
    for batch in batches:
        key = batch.column(0).to_numpy()
        cuts = [0, *(np.flatnonzero(key[1:] != key[:-1]) + 1).tolist(), len(key)]
        for a, b in zip(cuts, cuts[1:]):
            if b > a:
                if own and key[a] != now:
                    yield now, own
                    own = []
                now = int(key[a])
                own.append(batch.slice(a, b - a))
    if own:
        yield now, own


def _count_block(shards: int):
    """From a block's (block, doc_id, held_out, text): its distinct n-grams by shard, with their training counts."""

    def run(rows: pa.Table) -> pa.Table:
        keys, counts = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for batch in chunked(rows.to_batches(), "text", CHUNK):
            g, size = _grams(batch.column(3))
            learned = np.repeat(~batch.column(2).to_numpy(zero_copy_only=False).astype(bool), size)
            for part, one in ((g[learned], 1), (g[~learned], 0)):
                k, c = np.unique(part, return_counts=True)
                keys.append(k)
                counts.append(c.astype(np.int64) * one)
            if sum(map(len, keys)) > CHUNK + 2 * len(keys[0]):
                keys, counts = ([x] for x in _added(keys, counts))
        k, c = _added(keys, counts)
        order, ends = _shard_order(k, shards)
        k, c = k[order], c[order]
        got = [(i, k[a:b], c[a:b]) for i, (a, b) in enumerate(zip(ends, ends[1:])) if b > a]
        block = rows.column(0)[0].as_py()
        return pa.table(
            [pa.array([i for i, _, _ in got], pa.int64()), pa.array([block] * len(got), pa.int64()), pa.array([len(x) for _, x, _ in got], pa.int64()),
             pa.array([_pack(np.diff(x, prepend=0)) for _, x, _ in got], pa.binary()), pa.array([_pack(x) for _, _, x in got], pa.binary())],
            names=["shard", "block", "size", "grams", "counts"],
        )

    return run


def _smoothed(grams: np.ndarray, n: np.ndarray, pairs: np.ndarray, gain: float = GAIN, least: int = MIN_COUNT, pull: float = PULL) -> np.ndarray:
    """Probability of the last byte of each of a shard's sorted n-grams after the others.

    ``n``: their training counts; ``pairs[c, s]``: how often byte s follows c in all training texts.
    """
    root = pairs.sum(0)
    p = (root + 0.5) / (root.sum() + 0.5 * 257)
    levels, ups = [(grams, n)], []
    for k in range(DEPTH - 1, 0, -1):
        key, up = np.unique(levels[-1][0] & ((1 << (8 * (k + 1))) - 1), return_inverse=True)
        levels.append((key, np.bincount(up, weights=levels[-1][1], minlength=len(key))))
        ups.append(up)
    levels, ups = levels[::-1], ups[::-1]
    levels[0] = (levels[0][0], pairs[levels[0][0] >> 8, levels[0][0] & 255].astype(float))
    tots, prev = None, None
    for k, (key, count) in enumerate(levels, 1):
        count = count.astype(float)
        ctx = key >> 8
        nth = np.cumsum(np.concatenate([[0], (ctx[1:] != ctx[:-1]).astype(np.int64)]))
        if k == 1:  # of a byte, a shard has some next ones only
            suffix, un, utot = key & 255, root[key & 255], root.sum()
            tot = pairs.sum(1)[ctx].astype(float)
            logs = np.zeros(pairs.shape)
            seen = pairs > 0
            row, col = np.nonzero(seen)
            logs[seen] = pairs[seen] * np.log(pairs[seen] / pairs.sum(1)[row] / (root[col] / max(1, root.sum())))
            worth, kinds = logs.sum(1)[ctx], seen.sum(1)[ctx]
        else:
            suffix = ups[k - 2]
            un, utot = prev[suffix], tots[suffix]
            tot = np.bincount(nth, weights=count)[nth]
            has = count > 0
            logs = np.zeros(len(key))
            logs[has] = count[has] * np.log(count[has] / tot[has] / (un[has] / utot[has]))
            worth, kinds = np.bincount(nth, weights=logs)[nth], np.bincount(nth, weights=has)[nth]
        kept = (tot >= least) & (worth >= gain * (kinds + 1))
        p = np.where(kept, (count + pull * p[suffix]) / (tot + pull), p[suffix])
        tots, prev = tot, count
    return p


def _score_shards(pairs):
    """From the n-grams of all blocks by shard: the log10 probabilities of each block's, in the same order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for shard, rows in _by_block(batches):
            own = [r for batch in rows for r in zip(*(batch.column(i).to_pylist() for i in (1, 2, 3, 4)))]
            keys, counts, held = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], 0
            for _, size, grams, count in own:
                keys.append(np.cumsum(_unpack(grams, size)))
                counts.append(_unpack(count, size))
                held += size
                if held > 4_000_000 + 2 * len(keys[0]):
                    keys, counts = ([x] for x in _added(keys, counts))
                    held = len(keys[0])
            k, c = _added(keys, counts)
            log_p = np.log10(_smoothed(k, c, pairs.value)).astype(np.float32)
            for block, size, grams, _ in own:
                found = log_p[np.searchsorted(k, np.cumsum(_unpack(grams, size)))]
                yield pa.RecordBatch.from_arrays([pa.array([block], pa.int64()), pa.array([shard], pa.int64()), pa.array([size], pa.int64()), pa.array([_pack(found)], pa.binary())], names=["block", "shard", "size", "logs"])

    return run


def _block_scores(texts: list[pa.Array], logs: np.ndarray, shards: int) -> Iterator[np.ndarray]:
    """log10 probability of each text of each of a block's chunks."""
    parts = []
    for col in texts:
        g, size = _grams(col)
        key, where = np.unique(g, return_inverse=True)
        parts.append((key, where.astype(np.int32), size))
    keys = np.unique(np.concatenate([x[0] for x in parts]))
    if len(logs) != len(keys):
        raise RuntimeError("a block's n-grams changed between two readings of the documents")
    log_p = np.empty(len(keys))
    log_p[_shard_order(keys, shards)[0]] = logs
    for key, where, size in parts:
        row = np.repeat(np.arange(len(size)), size)
        yield np.bincount(row, weights=log_p[np.searchsorted(keys, key)][where], minlength=len(size))


def pair_counts(train: DataFrame) -> np.ndarray:
    """How often each byte follows each other one in the training texts, their begins and ends included."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(65536, np.int64)
        for batch in chunked(batches, "text", 2_000_000):
            buf, first, last = _framed(batch.column(0))
            pair = (buf[:-1].astype(np.int64) << 8) | buf[1:]
            total += np.bincount(pair, minlength=65536)
            if len(first) > 1:  # from a text's end to the padding of the next one
                total[(BEGIN_END << 8) | PAD] -= len(first) - 1
            total[(PAD << 8) | PAD] -= len(first) * (DEPTH - 2)
            total[(PAD << 8) | BEGIN_END] -= len(first)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(total[at], pa.int64())], names=["pair", "n"])

    out = np.zeros(65536, np.int64)
    for r in train.select("text").mapInArrow(run, "pair long, n long").groupBy("pair").agg(F.sum("n").alias("n")).collect():
        out[r.pair] = r.n
    return out.reshape(256, 256)


@dataclass
class SuffixTree:
    """A tree that fits one worker, as an automaton over byte classes: next state and log10 probability of each."""

    classes: np.ndarray  # byte -> class; the last class holds the bytes that training never saw
    step: np.ndarray
    log_p: np.ndarray
    start: int
    contexts: int

    @classmethod
    def build(cls, kept: list[tuple[np.ndarray, np.ndarray, np.ndarray]], pull: float = PULL) -> SuffixTree:
        """``kept[k]`` holds the retained contexts of k bytes as (context, next byte, count) rows; ``kept[0]`` is the root's."""
        root = np.bincount(kept[0][1].astype(np.int64), weights=kept[0][2], minlength=256)
        used = root > 0
        used[BEGIN_END] = True
        seen = np.flatnonzero(used)
        classes = np.full(256, len(seen), np.int64)
        classes[seen] = np.arange(len(seen))
        width, depth = len(seen) + 1, len(kept) - 1
        top = np.append(root[seen], 0) + 0.5
        # States: retained contexts, their suffixes and their prefixes (so that reading a byte never loses a context).
        parts: list[list[np.ndarray]] = [[np.zeros(1, np.int64)], *([] for _ in range(depth))]
        if depth:
            parts[1].append(np.array([BEGIN_END], np.int64))
        for k in range(1, depth + 1):
            c = np.unique(kept[k][0])
            for size in range(1, k + 1):
                for skip in range(k - size + 1):
                    parts[size].append((c >> (8 * skip)) & ((1 << (8 * size)) - 1))
        levels = [np.unique(np.concatenate(x)) if x else np.zeros(0, np.int64) for x in parts]
        first = np.cumsum([0] + [len(x) for x in levels])
        p = np.zeros((first[-1], width))
        p[0] = top / (root.sum() + 0.5 * 257)
        step = np.zeros((first[-1], width), np.int32)
        for k in range(depth + 1):
            own, lo, hi = levels[k], first[k], first[k + 1]
            if k and hi > lo:
                up = np.searchsorted(levels[k - 1], own & ((1 << (8 * (k - 1))) - 1)) + first[k - 1]
                n = np.zeros((hi - lo, width))
                np.add.at(n, (np.searchsorted(own, kept[k][0]), classes[kept[k][1]]), kept[k][2])
                total = n.sum(1, keepdims=True)
                p[lo:hi] = np.where(total > 0, (n + pull * p[up]) / (total + pull), p[up])
            full = (own[:, None] << 8) | seen[None, :]
            to = np.zeros(full.shape, np.int32)
            open_ = np.ones(full.shape, bool)
            for d in range(min(depth, k + 1), 0, -1):
                if len(levels[d]):
                    want = full & ((1 << (8 * d)) - 1)
                    at = np.minimum(np.searchsorted(levels[d], want), len(levels[d]) - 1)
                    hit = open_ & (levels[d][at] == want)
                    to[hit] = (at + first[d])[hit]
                    open_ &= ~hit
            step[lo:hi, :-1] = to
        start = int(np.searchsorted(levels[1], BEGIN_END) + first[1]) if depth else 0
        return cls(classes, step, np.log10(p).astype(np.float32), start, int(first[-1]))

    def score(self, col: pa.Array) -> np.ndarray:
        """log10 probability of each text of a string column."""
        buf, first, last = _framed(col)
        syms = self.classes.astype(np.uint8)[buf]
        size = last - first
        count = -(-size // WIDTH)
        row = np.repeat(np.arange(len(size)), count)
        nth = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
        begin = first[row] + nth * WIDTH
        length = np.minimum(WIDTH, last[row] - begin)
        order = np.argsort(-length, kind="stable")
        row, nth, begin, length = row[order], nth[order], begin[order], length[order]
        width = self.step.shape[1]
        step, log_p = self.step.ravel(), self.log_p.ravel()
        # A later piece of a text finds its state from the DEPTH bytes before it.
        state = np.zeros(len(row), np.int64)
        for t in range(DEPTH, 0, -1):
            state = step[state * width + syms[begin - t]].astype(np.int64)
        state[nth == 0] = self.start
        total = np.zeros(len(row))
        live = np.searchsorted(-length, -np.arange(WIDTH), side="left")
        for t in range(WIDTH):
            k = live[t]
            if not k:
                break
            at = state[:k] * width + syms[begin[:k] + t]
            total[:k] += log_p[at]
            state[:k] = step[at]
        return np.bincount(row, weights=total, minlength=len(size))


def words_of(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


def word_counts(train: DataFrame) -> DataFrame:
    """word and n of the training texts' words, ends apart."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()
        for batch in batches:
            for t in batch.column(0):
                seen.update(words_of(t.as_py()))
                if len(seen) > 300_000:
                    yield pa.RecordBatch.from_arrays([pa.array(list(seen), pa.string()), pa.array(list(seen.values()), pa.int64())], names=["word", "n"])
                    seen.clear()
        if seen:
            yield pa.RecordBatch.from_arrays([pa.array(list(seen), pa.string()), pa.array(list(seen.values()), pa.int64())], names=["word", "n"])

    return train.select("text").mapInArrow(run, "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))


def score_texts(docs: DataFrame, held_out, head: int = HEAD) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score of every document of ``docs``.

    ``held_out`` is a boolean column; the rows where it is false are learned from.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", held_out.alias("held_out"))
    train = rows.filter(~F.col("held_out"))
    size = rows.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0)) + F.count("*")).first()[0]
    blocks = 1 + int(size // BLOCK)
    shards = min(4096, 16 + blocks)
    placed = rows.select(F.pmod(F.xxhash64("doc_id", "text"), F.lit(blocks)).alias("block"), "doc_id", "held_out", "text")
    pairs = docs.sparkSession.sparkContext.broadcast(pair_counts(train))
    grams = placed.groupBy("block").applyInArrow(_count_block(shards), "shard long, block long, size long, grams binary, counts binary")
    logs = grams.repartition("shard").sortWithinPartitions("shard").mapInArrow(_score_shards(pairs), "block long, shard long, size long, logs binary")
    counts = cut(word_counts(train))
    ends = train.count()
    n_words, kinds = counts.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count("*")).first()
    big_n, big_v = n_words + ends, kinds + (ends > 0)
    frequent = {r.word.encode("utf-8", "surrogatepass"): (math.log10(r.n + 1), r.n) for r in at_most(counts, head).collect()}
    rare = kinds > len(frequent)
    edge = min((n for _, n in frequent.values()), default=0)  # the head holds every word from this count on
    shared = docs.sparkSession.sparkContext.broadcast({w: v for w, (v, _) in frequent.items()})
    end = (math.log10(ends + 1), int(ends > 0))

    def run(own: pa.Table, found: pa.Table) -> pa.Table:
        get = shared.value.get
        texts = list(chunked(own.to_batches(), "text", CHUNK))
        found = sorted(zip(*(found.column(i).to_pylist() for i in (1, 2, 3))), key=lambda x: x[0])
        logs = np.concatenate([_unpack(x, n, np.float32) for _, n, x in found])
        return pa.Table.from_batches([scored_batch(x, scores, get) for x, scores in zip(texts, _block_scores([x.column(3) for x in texts], logs, shards))])

    def scored_batch(batch: pa.RecordBatch, scores: np.ndarray, get) -> pa.RecordBatch:
        size, found, base, tails = [], [], [], []
        for t in batch.column(3):
            words = words_of(t.as_py())
            logs = list(map(get, words))
            size.append(len(words) + 1)
            if None in logs:
                rest = Counter(w for w, x in zip(words, logs) if x is None)
                logs = [x for x in logs if x is not None]
                tails.append([{"word": w, "tf": n} for w, n in rest.items()] if rare else [])
            else:
                tails.append([])
            found.append(len(logs) + end[1])
            base.append(math.fsum(logs) + end[0])
        kind = pa.list_(pa.struct([("word", pa.string()), ("tf", pa.int64())]))
        return pa.RecordBatch.from_arrays(
            [batch.column(1), batch.column(2), pa.array(size, pa.int64()), pa.array(found, pa.int64()), pa.array(base, pa.float64()), pa.array(scores, pa.float64()), pa.array(tails, kind)],
            names=["doc_id", "held_out", "n_tokens", "known", "base", "score", "tail"],
        )

    # Both uses of the documents by block read one shuffle.
    scored = placed.groupBy("block").cogroup(logs.groupBy("block")).applyInArrow(run, "doc_id long, held_out boolean, n_tokens long, known long, base double, score double, tail array<struct<word string, tf long>>")
    whole = F.lit(math.log10(big_n + big_v + 1))
    if rare:
        scored = cut(scored.withColumn("rid", F.monotonically_increasing_id()))
        tail = scored.select("rid", F.inline("tail")).join(counts.filter(F.col("n") < edge) if edge else counts, "word")
        more = tail.groupBy("rid").agg(F.sum("tf").alias("more_known"), F.sum(F.col("tf") * F.log10(F.col("n") + 1)).alias("more_base"))
        scored = scored.join(more, "rid", "left")
    else:
        scored = scored.withColumns({"more_known": F.lit(0).cast("long"), "more_base": F.lit(0.0)})
    return scored.select(
        "doc_id", "held_out", "n_tokens", (F.col("known") + F.coalesce("more_known", F.lit(0))).alias("n_known"), F.lit(int(big_n)).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("more_base", F.lit(0.0)) - F.col("n_tokens") * whole).alias("base_score"), "score",
    )


def lm_scores(docs: DataFrame) -> DataFrame:
    """Scores by a model of the documents whose crc32(doc_id) mod 7 is not 2."""
    return score_texts(docs, crc_mod("doc_id", 7) == 2)
