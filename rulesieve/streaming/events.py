"""Rules on streams: windows, late rows, duplicates, incremental support, and pair violations within a key."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..operators.support import BIG, big

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files_a_batch: int = 1) -> DataFrame:
    """Event files as they come; times are instants of the session's zone."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_a_batch).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(df: DataFrame, ts: str = "ts", width: str = "1 hour", slide: str | None = None) -> DataFrame:
    """(start_at, event_type, n) of tumbling or sliding windows; the same plan for batch and stream."""
    w = F.window(ts, width, slide) if slide else F.window(ts, width)
    return df.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start_at"), "event_type", "n")


def without_repeats(df: DataFrame, keys: list[str], ts: str = "ts", late: str = "10 minutes") -> DataFrame:
    """A stream without exact repeats that arrive within the watermark."""
    return df.withWatermark(ts, late).dropDuplicatesWithinWatermark(keys)


def group_changes(old: DataFrame, new: DataFrame, attr: str) -> DataFrame:
    """One row ``gain``: how much support an equality on ``attr`` gains when ``new`` rows join the counted groups ``old``
    (attr, n): a group that grows from c to c + d gains (c + d)(c + d - 1) - c(c - 1) pairs."""
    d = new.filter(F.col(attr).isNotNull()).groupBy(attr).agg(F.count("*").alias("d"))
    met = d.join(old.select(attr, "n"), attr, "left").withColumn("c", F.coalesce("n", F.lit(0)))
    after = big(F.col("c") + F.col("d")) * (big(F.col("c") + F.col("d")) - 1)
    return met.agg(F.coalesce(F.sum((after - big("c") * (big("c") - 1)).cast(BIG)), F.lit(0)).cast(BIG).alias("gain"))


def merge_counts(old: DataFrame, new: DataFrame, attr: str) -> DataFrame:
    d = new.filter(F.col(attr).isNotNull()).groupBy(attr).agg(F.count("*").alias("n"))
    return old.select(attr, "n").unionByName(d).groupBy(attr).agg(F.sum("n").alias("n"))


class SupportKeeper:
    """``foreachBatch`` sink that keeps group counts in a folder and the support of an equality up to date.

    A batch's counts lie under its number, so a batch that runs again writes the same once more.
    """

    def __init__(self, folder: str, attr: str) -> None:
        self.folder, self.attr, self.support, self.done = folder, attr, 0, -1

    def __call__(self, batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        if number <= self.done:
            return
        old = spark.read.parquet(f"{self.folder}/{self.done}") if self.done >= 0 else spark.createDataFrame([], f"{self.attr} {dict(batch.dtypes)[self.attr]}, n long")
        batch = batch.persist()
        gain = group_changes(old, batch, self.attr).first().gain
        merge_counts(old, batch, self.attr).write.mode("overwrite").parquet(f"{self.folder}/{number}")
        batch.unpersist()
        self.support += int(gain)
        self.done = number


class PairViolations(StatefulProcessor):
    """For each key how many rows hold each value, and on every batch the ordered pairs that differ."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.counts = handle.getMapState("counts", "value string", "n long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        for pdf in rows:
            for v, n in pdf["v"].value_counts().items():
                have = self.counts.getValue((v,))[0] if self.counts.containsKey((v,)) else 0
                self.counts.updateValue((v,), (have + int(n),))
        ns = [self.counts.getValue(k)[0] for k in self.counts.keys()]
        total = sum(ns)
        yield pd.DataFrame({"key": [str(key[0])], "pairs": [total * (total - 1)], "differing": [total * total - sum(n * n for n in ns)]})

    def close(self) -> None:
        pass


def violations_by_key(stream: DataFrame, key: str, value: str) -> DataFrame:
    """Running (key, pairs, differing) of a stream: pairs within a key, and those whose ``value`` differs."""
    keyed = stream.select(F.col(key).cast("string").alias("key"), F.col(value).cast("string").alias("v")).filter("key is not null and v is not null")
    return keyed.groupBy("key").transformWithStateInPandas(PairViolations(), "key string, pairs long, differing long", "Update", "None")


def enrich(stream: DataFrame, table: DataFrame, on: str) -> DataFrame:
    """Stream-static join."""
    return stream.join(table, on, "left")


def within(left: DataFrame, right: DataFrame, by: str, seconds: int, late: str = "10 minutes") -> DataFrame:
    """Stream-stream interval join of one key: right rows up to ``seconds`` after the left one."""
    a = left.withWatermark("ts", late).alias("a")
    b = right.withWatermark("ts", late).alias("b")
    near = (F.col(f"a.{by}") == F.col(f"b.{by}")) & (F.col("b.ts") >= F.col("a.ts")) & (F.col("b.ts") <= F.col("a.ts") + F.expr(f"interval {seconds} seconds"))
    return a.join(b, near).select(F.col("a.event_id").alias("left_id"), F.col("b.event_id").alias("right_id"))
