"""Token counts with the whole-token shortcut.

Pieces of the vocabulary never hold a word mark after another character, so a text falls into pre-tokens (a run
of word marks and what follows up to the next) that are encoded independently. Offline it is proved, by encoding
each vocabulary string alone, which strings are one token; pre-tokens equal to one of those count one, and only
the rest is merged by the library, each distinct one once a worker.

Defined cases: null and empty texts have no token; a lone surrogate counts like the replacement character; rows
with equal doc_id are each counted; other columns are ignored; an empty table gives no rows. Nothing is truncated.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import chunked, worker_state

MARK = "▁"
LIMIT = 4096
#: Merged pre-tokens that a worker remembers, and the longest that it does.
REMEMBERED, LONGEST = 300_000, 64

_RUN = re.compile(f"{MARK}+[^{MARK}]*")


class PieceCounter(dict):
    """Tokens of each pre-token: proved ones to begin with, merged ones as they come."""

    def __init__(self, model: bytes) -> None:
        import sentencepiece

        super().__init__()
        self.lib = sentencepiece.SentencePieceProcessor(model_proto=model)
        self.whole = self.prove()
        self.update(self.whole)
        self.ok = not any(MARK in p.lstrip(MARK) for p in map(self.lib.id_to_piece, range(self.lib.get_piece_size())))
        self.plain = all(self.lib.encode_as_pieces(t) == self.lib.encode_as_pieces(f" {t}".removeprefix(" ")) for t in ("a", "a b")) and self.lib.encode("  a  ") != self.lib.encode("a")

    def prove(self) -> dict[str, int]:
        """Vocabulary strings of the form word mark + rest that the library encodes as one token."""
        lib = self.lib
        own = [p for i in range(lib.get_piece_size()) if len(p := lib.id_to_piece(i)) > 1 and p[0] == MARK and MARK not in p[1:] and not lib.is_control(i) and not lib.is_unknown(i) and not lib.is_byte(i)]
        return {p: 1 for p, ids in zip(own, lib.encode([p[1:] for p in own], num_threads=1)) if len(ids) == 1}

    def __missing__(self, word: str) -> int:
        n = len(self.lib.encode(word[1:].replace(MARK, " "))) if word != MARK else 1
        if len(word) <= LONGEST:
            if len(self) > REMEMBERED + len(self.whole):
                self.clear()
                self.update(self.whole)
            self[word] = n
        return n

    def count(self, text: str | None) -> int:
        if not text:
            return 0
        if not (self.ok and self.plain):
            return len(self.lib.encode(text))
        text = text.replace(" ", MARK)
        if MARK + MARK not in text and text[0] != MARK:
            return sum(map(self.__getitem__, [MARK + w for w in text.split(MARK) if w])) + text.endswith(MARK)
        return sum(map(self.__getitem__, _RUN.findall(MARK + text)))


def counter_of(shared) -> PieceCounter:
    """The worker's counter for a broadcast (checksum, model)."""
    return worker_state(("tokens", shared.value[0]), lambda: PieceCounter(shared.value[1]))


def count_tokens(docs: DataFrame, model_path: str, limit: int = LIMIT) -> DataFrame:
    """doc_id, n_bytes, n_tokens and over_limit of every document of ``docs`` (doc_id, text)."""
    import zlib

    with open(model_path, "rb") as f:
        model = f.read()
    shared = docs.sparkSession.sparkContext.broadcast((zlib.crc32(model), model))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = counter_of(shared)
        for batch in chunked(batches, "text", 16_000_000):
            counts = [counter.count(t.as_py()) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(counts, pa.int64())], names=["doc_id", "n_bytes", "n_tokens"])

    sized = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"))
    return sized.mapInArrow(run, "doc_id long, n_bytes long, n_tokens long").withColumn("over_limit", F.col("n_tokens") > limit)
