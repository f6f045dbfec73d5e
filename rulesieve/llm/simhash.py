"""SimHash near-dedup with deletion-variant signatures.

A 64-bit fingerprint is cut into two segments of 32 bits. Fingerprints that differ in two bits or fewer differ
in at most one bit of one of the segments, and two segments differing in at most one bit agree once that bit is
masked (equal ones under every mask). So each segment is indexed by its 32 one-wildcard variants, equal keys are
joined, and the candidates are verified on all 64 bits.

Defined cases: null and empty texts, and texts without words, have fingerprint zero and link like any other;
equal fingerprints meet as one representative (their smallest doc_id); rows with equal doc_id give equal rows of
the result, a null doc_id takes part with its text's fingerprint but is never a representative; other columns
are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import _Forest, chunked, connected_components, cut, small_batches

MAX_BITS = 2
SEGMENT_BITS = 32
#: Members of one index key that one task compares; larger keys are cut into a grid of blocks.
BLOCK = 2048
#: Ids (8 bytes each) that a broadcast may hold.
BROADCAST_IDS = 1_000_000


def fingerprint(text: str | None, shingle: int = 3) -> int:
    """Majority of the bits of the shingles' 64-bit hashes; ties give 0."""
    words = text.encode("utf-8", "surrogatepass").lower().split() if text else []
    if not words:
        return 0
    h = xxhash.xxh64_intdigest
    if len(words) < shingle:
        grams = [b" ".join(words)]
    elif shingle == 3:
        grams = [b"%b %b %b" % g for g in zip(words, words[1:], words[2:])]
    else:
        grams = [b" ".join(words[i : i + shingle]) for i in range(len(words) - shingle + 1)]
    ones = np.zeros(64, np.int64)
    for i in range(0, len(grams), 65_536):
        part = np.fromiter((h(g, 42) for g in grams[i : i + 65_536]), dtype=">u8", count=min(65_536, len(grams) - i))
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(grams)).tobytes(), "big", signed=True)


def fingerprints(docs: DataFrame, shingle: int = 3) -> DataFrame:
    """doc_id and the fingerprint as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in chunked(batches, "text"):
            prints = [fingerprint(t.as_py(), shingle) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(prints, pa.int64())], names=["doc_id", "fp"])

    small_batches(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, fp long")


def _keys():
    """Index keys of column ``fp``: 32 for each half, each with one bit masked and its number in the upper bits."""
    half = 0xFFFFFFFF
    out = []
    for s in range(2):
        seg = F.shiftrightunsigned("fp", 32).bitwiseAND(F.lit(half)) if s else F.col("fp").bitwiseAND(F.lit(half))
        for i in range(SEGMENT_BITS):
            out.append(seg.bitwiseAND(F.lit(half & ~(1 << i))).bitwiseOR(F.lit((s * SEGMENT_BITS + i) << 32)))
    return F.array(*out)


def _verify(max_bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forest = _Forest()
        for batch in batches:
            col = batch.column(0)
            reps = col.flatten()
            off = np.asarray(col.offsets) - np.asarray(col.offsets)[0]
            fps = reps.field("fp").to_numpy(zero_copy_only=False).view(np.uint64)
            ids = reps.field("rep").to_pylist()
            size = np.diff(off)
            two = off[:-1][size == 2]
            near = np.bitwise_count(fps[two] ^ fps[two + 1]) <= max_bits
            for i in two[near].tolist():
                forest.join(ids[i], ids[i + 1])
            for a, n in zip(off[:-1][size > 2].tolist(), size[size > 2].tolist()):
                own = fps[a : a + n]
                for i in range(n - 1):
                    for j in (np.flatnonzero(np.bitwise_count(own[i + 1 :] ^ own[i]) <= max_bits) + i + 1).tolist():
                        forest.join(ids[a + i], ids[a + j])
        kids, roots = forest.pairs()
        for i in range(0, len(kids), 100_000):
            yield pa.RecordBatch.from_arrays([pa.array(kids[i : i + 100_000], pa.int64()), pa.array(roots[i : i + 100_000], pa.int64())], names=["a", "b"])

    return run


def near_groups(prints: DataFrame, max_bits: int = MAX_BITS, block: int = BLOCK) -> DataFrame:
    """``prints`` (doc_id, fp) with the component of each fingerprint: smallest doc_id reachable over links of ``max_bits`` or fewer."""
    if not 0 <= max_bits <= 2:
        raise ValueError("two segments with one wildcard cover up to two differing bits")
    prints = cut(prints)
    # The rows of ``reps`` are small but become 64 each, so they are not coalesced.
    parts = max(int(prints.sparkSession.conf.get("spark.sql.shuffle.partitions")), prints.sparkSession.sparkContext.defaultParallelism)
    reps = cut(prints.groupBy("fp").agg(F.min("doc_id").alias("rep")).repartition(parts, "fp"))
    keyed = reps.filter("rep is not null").select("fp", "rep", F.explode(_keys()).alias("key"))
    shared = keyed.groupBy("key").agg(F.count("*").alias("n")).filter("n > 1").select("key", F.ceil(F.col("n") / block).cast("int").alias("g"))
    met = keyed.join(shared, "key")
    # Members of a large key fall into g blocks; a pair of them meets in the cell of its two blocks.
    own = F.pmod(F.xxhash64("fp"), F.col("g"))
    met = met.select("fp", "rep", "key", F.explode(F.when(F.col("g") == 1, F.array(F.lit(0).cast("long"))).otherwise(F.transform(F.sequence(F.lit(0), F.col("g") - 1), lambda o: F.least(own, o.cast("long")) * F.col("g") + F.greatest(own, o.cast("long"))))).alias("cell"))
    groups = met.groupBy("key", "cell").agg(F.collect_list(F.struct("fp", "rep")).alias("members")).select("members")
    edges = groups.mapInArrow(_verify(max_bits), "a long, b long")
    comp = connected_components(edges, contracted=True)
    whole = cut(reps.join(comp, reps.rep == comp.node, "left").select("fp", F.coalesce("up", "rep").alias("component_id")))
    return prints.join(whole, "fp", "left")


def simhash_dedup(docs: DataFrame, shingle: int = 3, max_bits: int = MAX_BITS) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id and kept of every document."""
    out = near_groups(fingerprints(docs, shingle), max_bits)
    return out.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(False)).alias("kept"))


def drop_near_copies(docs: DataFrame, shingle: int = 3, max_bits: int = MAX_BITS) -> DataFrame:
    """One document of each group, with the columns the documents came with.

    A row goes if its doc_id is not the smallest of its group; rows that repeat a doc_id are told apart by their
    fingerprints, so every group keeps its smallest document. Rows without a doc_id stay. Texts are not shuffled as
    long as the ids to drop number at most ``BROADCAST_IDS``; beyond that they meet in a shuffled hash join.
    """
    rows = near_groups(fingerprints(docs, shingle), max_bits).filter("doc_id is not null").withColumn("stays", F.col("doc_id") == F.col("component_id"))
    ids = rows.groupBy("doc_id").agg(F.max("stays").alias("some"), F.min("stays").alias("all"))
    drop = cut(ids.filter("not all"))
    n, mixed = drop.agg(F.count("*"), F.count_if("some")).first()
    side = (lambda df: F.broadcast(df)) if n <= BROADCAST_IDS else (lambda df: df.hint("shuffle_hash"))
    out = docs.join(side(drop.select(F.col("doc_id").alias("__simhash_gone"))), F.col("doc_id").cast("long") == F.col("__simhash_gone"), "left_anti")
    if mixed:
        # The same doc_id stands for a text that stays and for one that goes: these rows are read by fingerprint.
        both = cut(rows.join(drop.filter("some"), "doc_id", "left_semi").filter("not stays").groupBy("doc_id").agg(F.collect_set("fp").alias("__simhash_prints")))
        again = docs.join(side(both.withColumnRenamed("doc_id", "__simhash_id")), F.col("doc_id").cast("long") == F.col("__simhash_id"))
        out = out.unionByName(_without(again, docs.columns, shingle))
    return out.select(*docs.columns)


def _without(rows: DataFrame, columns: list[str], shingle: int) -> DataFrame:
    """``columns`` of the rows whose text's fingerprint is not among ``__prints``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in chunked(batches, "text"):
            at = batch.schema.get_field_index
            keep = [fingerprint(t.as_py(), shingle) not in p for t, p in zip(batch.column(at("text")), batch.column(at("__simhash_prints")).to_pylist())]
            yield pa.RecordBatch.from_arrays([batch.column(at(c)) for c in columns], names=columns).filter(pa.array(keep, pa.bool_()))

    return rows.mapInArrow(run, rows.select(*columns).schema)
