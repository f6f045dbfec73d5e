"""Benchmark decontamination by pigeonhole edit matching.

A test item of m characters may differ from a passage by k = floor(rate * m) edits. Cut into k + 1 pieces, at
least one piece must then occur unchanged, so all pieces of all items are looked up exactly in every document
(one automaton, one pass), and each place that a hit points at is verified with Myers' bit-parallel distance.

Defined cases: texts and items are compared in lower case with each run of white space as one blank; null or
blank texts and items match nothing; items with equal text are all reported; a null id stays null; other
columns of either table are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import uuid
from collections import defaultdict
from collections.abc import Iterator

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import chunked, filter_texts, worker_state

ERROR_RATE = 0.06
#: Characters of test items that one automaton holds; more items are matched in several passes.
BLOCK_CHARS = 32_000_000

SCHEMA = "doc_id long, item_id long, distance int, start_at int, end_at int"


def normalise(text: str | None) -> str:
    return " ".join(text.split()).lower() if text else ""


def pieces(item: str, edits: int) -> list[tuple[int, str]]:
    """``edits`` + 1 adjoining pieces of nearly equal length with their offsets."""
    n = min(edits + 1, len(item))
    ends = [len(item) * i // n for i in range(n + 1)]
    return [(a, item[a:b]) for a, b in zip(ends, ends[1:])]


def myers(pattern: str, text: str) -> tuple[int, int]:
    """Least edit distance between ``pattern`` and any substring of ``text``, and where the first such one ends."""
    m = len(pattern)
    full = (1 << m) - 1
    top = 1 << (m - 1)
    peq: dict[str, int] = defaultdict(int)
    for i, c in enumerate(pattern):
        peq[c] |= 1 << i
    pv, mv, score, best, at = full, 0, m, m, 0
    get = peq.get
    for j, c in enumerate(text, 1):
        eq = get(c, 0)
        xv = eq | mv
        xh = (((eq & pv) + pv) ^ pv) | eq
        ph = mv | (~(xh | pv) & full)
        mh = pv & xh
        if ph & top:
            score += 1
        elif mh & top:
            score -= 1
            if score < best:
                best, at = score, j
        ph = (ph << 1) & full
        mh = (mh << 1) & full
        pv = mh | (~(xv | ph) & full)
        mv = ph & xv
    return best, at


class Matcher:
    """All items of one block, ready to search texts."""

    def __init__(self, items: list[tuple[int | None, str]], rate: float) -> None:
        self.items = [(i, t, int(len(t) * rate)) for i, t in items]
        where: dict[str, list[tuple[int, int]]] = defaultdict(list)
        for k, (_, text, edits) in enumerate(self.items):
            for off, piece in pieces(text, edits):
                where[piece].append((k, off))
        self.auto = ahocorasick.Automaton()
        for piece, spots in where.items():
            self.auto.add_word(piece, (len(piece), spots))
        if where:
            self.auto.make_automaton()
        self.empty = not where

    def search(self, text: str) -> Iterator[tuple[int | None, int, int, int]]:
        """(item, distance, start, end) of the best place of each item within its budget."""
        if self.empty or not text:
            return
        spots: dict[int, set[int]] = defaultdict(set)
        for end, (size, where) in self.auto.iter(text):
            for k, off in where:
                spots[k].add(end + 1 - size - off)
        for k, starts in spots.items():
            item, pattern, edits = self.items[k]
            m, found = len(pattern), None
            for s in starts:
                if s >= 0 and text.startswith(pattern, s):
                    found = min(found or (m + 1, 0, 0), (0, s, s + m))
            if found is None:
                lo = hi = None
                for s in [*sorted(starts), None]:
                    if s is not None and hi is not None and s - edits <= hi:
                        hi = max(hi, s + m + edits)
                        continue
                    if hi is not None:
                        window = text[max(0, lo) : hi]
                        d, e = myers(pattern, window)
                        if d <= edits:
                            back, b = myers(pattern[::-1], window[:e][::-1])
                            found = min(found or (m + 1, 0, 0), (d, max(0, lo) + e - b, max(0, lo) + e))
                    if s is not None:
                        lo, hi = s - edits, s + m + edits
            if found is not None:
                yield item, *found


def decontaminate(docs: DataFrame, items: DataFrame, rate: float = ERROR_RATE, block_chars: int = BLOCK_CHARS) -> DataFrame:
    """Every (document, test item) whose item occurs in the document within ``rate`` edits a character.

    ``docs`` has doc_id and text, ``items`` item_id and text. Result: doc_id, item_id, distance, and the place
    in the normalised text. Items go to the executors in blocks of at most ``block_chars`` characters; the
    documents are never shuffled.
    """
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").filter("text is not null")
    out = None
    for shared in _item_blocks(items, rate, block_chars):
        hits = texts.mapInArrow(_searcher(shared), SCHEMA)
        out = hits if out is None else out.unionByName(hits)
    return out


def _item_blocks(items: DataFrame, rate: float, block_chars: int) -> list:
    """The items as broadcast blocks of about ``block_chars`` characters."""
    known = items.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").alias("item")).filter(F.length(F.trim("item")) > 0)
    total = known.agg(F.sum(F.length("item").cast("long"))).first()[0] or 0
    blocks = max(1, -(-total // max(1, block_chars)))
    out = []
    for k in range(blocks):
        part = known.filter(F.pmod(F.xxhash64("item"), F.lit(blocks)) == k) if blocks > 1 else known
        rows = [(r.item_id, n) for r in part.collect() if (n := normalise(r.item))]
        out.append(items.sparkSession.sparkContext.broadcast((rows, rate, uuid.uuid4().hex)))
    return out


def _matcher_of(shared) -> Matcher:
    """The worker's automaton for a broadcast block."""
    return worker_state(("items", shared.value[2]), lambda: Matcher(*shared.value[:2]))


def _searcher(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = _matcher_of(shared)
        for batch in chunked(batches, "text"):
            rows = [(d, *hit) for d, t in zip(batch.column(0).to_pylist(), batch.column(1)) for hit in matcher.search(normalise(t.as_py()))]
            if rows:
                kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=["doc_id", "item_id", "distance", "start_at", "end_at"])

    return run


def drop_contaminated(docs: DataFrame, items: DataFrame, rate: float = ERROR_RATE, block_chars: int = BLOCK_CHARS) -> DataFrame:
    """The documents in which no test item occurs, with the columns they came with."""
    for shared in _item_blocks(items, rate, block_chars):
        docs = filter_texts(docs, lambda texts, b=shared: [next(_matcher_of(b).search(normalise(t)), None) is None for t in texts])
    return docs
