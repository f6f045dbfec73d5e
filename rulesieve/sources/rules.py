"""Rule sets as a Spark data source, and readers for the usual formats with declared schemas.

``spark.read.format("rules").load(folder)`` reads files of one rule a line; ``df.write.format("rules")`` writes them,
one file a task, committed together. Inputs are listed through Spark's file system, not by local paths.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..model import parse_rule, pattern_class

SCHEMA = "rule string, head string, n_body int, kind string"


def describe(text: str) -> tuple[str, str, int, str]:
    r = parse_rule(text)
    return str(r), str(r.head), len(r.body), pattern_class(r)


@dataclass
class Lines(InputPartition):
    rules: tuple[str, ...]


class RuleReader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.rules = [x for x in options.get("rules", "").splitlines() if x.strip()]
        self.parts = max(1, int(options.get("parts", "1")))

    def partitions(self) -> Sequence[InputPartition]:
        return [Lines(tuple(self.rules[i :: self.parts])) for i in range(self.parts)]

    def read(self, partition: Lines) -> Iterator[tuple]:
        yield from map(describe, partition.rules)


class RuleSource(DataSource):
    """``spark.read.format("rules").option("rules", text).load()``: rules given as text, one a line."""

    @classmethod
    def name(cls) -> str:
        return "rules"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return RuleReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(RuleSource)


def write_rules(df: DataFrame, path: str, mode: str = "overwrite") -> None:
    """Rules (column ``rule``) with what describes them, partitioned by their head."""
    df.write.mode(mode).partitionBy("head").parquet(path)


def read_rules(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def write_rule_text(df: DataFrame, path: str, mode: str = "overwrite") -> None:
    df.select("rule").write.mode(mode).text(path)


def read_rule_text(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.text(path).select(F.col("value").alias("rule")).filter("rule <> ''")


def read_table(spark: SparkSession, path: str, schema: str | None = None, kind: str = "parquet", **options) -> DataFrame:
    """Parquet, CSV, JSON or text; all but Parquet need a declared schema (nothing is inferred)."""
    if kind != "parquet" and kind != "text" and not schema:
        raise ValueError(f"{kind} needs a schema")
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema else reader).format(kind).load(path)


def read_jdbc(spark: SparkSession, url: str, table: str, column: str, bounds: tuple[int, int], parts: int, **properties) -> DataFrame:
    """A table over JDBC, read in ranges of a numeric column."""
    return spark.read.jdbc(url, table, column=column, lowerBound=bounds[0], upperBound=bounds[1], numPartitions=parts, properties=properties)


def save_lists(lists: DataFrame, table: str, buckets: int) -> None:
    """Position lists as a table bucketed and sorted by their key, so that steps join without a shuffle of it."""
    lists.write.mode("overwrite").bucketBy(buckets, "attr", "value").sortBy("attr", "value", "pos").saveAsTable(table)
