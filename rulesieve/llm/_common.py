"""Helpers shared by the training-data operators of this subpackage."""

from __future__ import annotations

import tempfile
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


#: Rows of one Arrow batch between Spark and Python: texts may be long, so the usual ten thousand rows bound nothing.
BATCH_ROWS = 1_000


def small_batches(spark: SparkSession) -> None:
    """Lower the session's rows of an Arrow batch to ``BATCH_ROWS``, a setting that may change at any time."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key)) <= BATCH_ROWS:
        spark.conf.set(key, BATCH_ROWS)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the parquet tables below ``sf_dir``."""
    small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """Keep the shared folder of ``spark.checkpoint.dir``; choose one only where a local session has none."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is not None:
        return
    named = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if named:
        sc.setCheckpointDir(named)
    elif sc.master.startswith("local") and not sc.master.startswith("local-cluster"):
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="checkpoints-"))
    else:
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")


def cut(df: DataFrame) -> DataFrame:
    """Write ``df`` to the shared checkpoint folder and go on from there."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint()


def crc_mod(id_col: str, modulus: int):
    """crc32 of the id as text, modulo ``modulus``; a null id counts as the empty text."""
    return F.pmod(F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")), F.lit(modulus))


def chunked(batches: Iterable[pa.RecordBatch], text: str, most: int = 4_000_000) -> Iterator[pa.RecordBatch]:
    """Cut Arrow batches so that each holds about ``most`` bytes of the named column (at least one row)."""
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        col = batch.column(batch.schema.get_field_index(text))
        sizes = np.array(pa.compute.fill_null(pa.compute.binary_length(col), 0).to_numpy(zero_copy_only=False), dtype=np.int64)
        block = np.cumsum(sizes + 16) // most
        starts = [0, *(np.flatnonzero(np.diff(block)) + 1).tolist(), n]
        for a, b in zip(starts, starts[1:]):
            if b > a:
                yield batch.slice(a, b - a)


_STATE: dict = {}


def worker_state(key, make: Callable):
    """What a worker keeps from task to task under ``key``; only the last key is kept, so operators that follow each
    other in one worker do not add up."""
    if key not in _STATE:
        _STATE.clear()
        _STATE[key] = make()
    return _STATE[key]


def forget() -> None:
    """Drop what earlier operators left in this worker."""
    _STATE.clear()


def filter_texts(docs: DataFrame, keep: Callable[[list[str | None]], list[bool]]) -> DataFrame:
    """The rows of ``docs`` whose text ``keep`` keeps, with all columns; narrow, so no text is shuffled."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget()
        for batch in chunked(batches, "text", 2_000_000):
            mask = keep(batch.column(batch.schema.get_field_index("text")).to_pylist())
            if any(mask):
                yield batch.filter(pa.array(mask, pa.bool_()))

    small_batches(docs.sparkSession)
    return docs.mapInArrow(run, docs.schema)


# --------------------------------------------------------------------------------------
# Connected components


class _Forest:
    """Union-find over 64-bit ids whose roots are the smallest ids."""

    def __init__(self) -> None:
        self.up: dict[int, int] = {}

    def root(self, x: int) -> int:
        up = self.up
        top = x
        while (p := up.get(top, top)) != top:
            top = p
        while (p := up.get(x, x)) != top and p != x:
            up[x] = top
            x = p
        return top

    def join(self, a: int, b: int) -> None:
        a, b = self.root(a), self.root(b)
        if a != b:
            self.up[max(a, b)] = min(a, b)

    def pairs(self) -> tuple[list[int], list[int]]:
        kids = [k for k in self.up if self.root(k) != k]
        return kids, [self.root(k) for k in kids]


def _contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    forest = _Forest()
    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            forest.join(a, b)
    kids, roots = forest.pairs()
    step = 100_000
    for i in range(0, len(kids), step):
        yield pa.RecordBatch.from_arrays([pa.array(kids[i : i + step], pa.int64()), pa.array(roots[i : i + step], pa.int64())], names=["node", "up"])


def connected_components(edges: DataFrame, contracted: bool = False) -> DataFrame:
    """Smallest reachable id of every node that can reach a smaller one.

    ``edges`` has two long columns (any names, any order, repeats and loops allowed; ``contracted``: the tasks that
    made them left forests already, so they are not read by Python a second time there). The result has
    ``node`` and ``up`` (the component's smallest id) for all nodes other than the smallest of their
    component, so a node without a row is its own component.

    Each task first contracts the edges it holds to a forest, so a node of any degree leaves at most one
    row a task; rows then meet by their larger end until every node has one parent, and pointer jumping
    shortens the chains. Nothing is gathered on the driver but counts.
    """
    a, b = edges.columns[:2]
    links = edges.select(F.greatest(F.col(a), F.col(b)).cast("long").alias("node"), F.least(F.col(a), F.col(b)).cast("long").alias("up")).filter("node <> up")
    schema = "node long, up long"
    ptr = cut((links if contracted else links.mapInArrow(_contract, schema)).distinct().repartition("node").mapInArrow(_contract, schema))
    while True:
        if ptr.groupBy("node").agg(F.min("up").alias("lo"), F.max("up").alias("hi")).filter("lo <> hi").isEmpty():
            break
        ptr = cut(ptr.repartition("node").mapInArrow(_contract, schema))
    ptr = ptr.distinct()
    while True:
        tops = ptr.select(F.col("up").alias("node")).distinct()
        moved = cut(tops.join(ptr, "node").select(F.col("node").alias("up"), F.col("up").alias("top")))
        if moved.isEmpty():
            return ptr
        ptr = cut(ptr.join(moved, "up", "left").select("node", F.coalesce("top", "up").alias("up")))


# --------------------------------------------------------------------------------------
# Bytes of many texts at once


def text_bytes(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of a string column in one array, and n+1 offsets; nulls are empty."""
    col = pa.compute.fill_null(col, "").cast(pa.large_binary())
    _, offsets, data = col.buffers()
    off = np.frombuffer(offsets, dtype=np.int64)[col.offset : col.offset + len(col) + 1]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def lanes(offsets: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Cut every text into pieces of ``width``: (row, start, end) of each piece, longest first."""
    size = np.diff(offsets)
    count = -(-size // width)
    row = np.repeat(np.arange(len(size)), count)
    nth = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
    start = offsets[:-1][row] + nth * width
    end = np.minimum(start + width, offsets[1:][row])
    order = np.argsort(start - end, kind="stable")
    return row[order], start[order], end[order]
