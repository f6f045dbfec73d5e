"""Named relations with declared keys, and the derived relations that the experiments run on."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

TID = "__tid"

# Declared keys of the base tables.
KEYS = {
    "region": ["r_regionkey"], "nation": ["n_nationkey"], "customer": ["c_custkey"], "supplier": ["s_suppkey"], "part": ["p_partkey"],
    "orders": ["o_orderkey"], "events": ["event_id"], "documents": ["doc_id"], "labels": ["doc_id"], "pages": ["page_id"],
    "conversations": ["conv_id", "turn"], "embeddings": ["vec_id"], "benchmark": ["item_id"],
}


@dataclass
class Catalog:
    """Relations by name; every relation carries a tuple id ``__tid``."""

    spark: SparkSession
    relations: dict[str, DataFrame] = field(default_factory=dict)

    def __getitem__(self, name: str) -> DataFrame:
        return self.relations[name]

    def add(self, name: str, df: DataFrame, key: list[str] | None = None) -> Catalog:
        self.relations[name] = with_tid(df, key)
        return self

    def attributes(self, name: str) -> dict[str, str]:
        return {c: t for c, t in self[name].dtypes if c != TID}


def with_tid(df: DataFrame, key: list[str] | None) -> DataFrame:
    """``df`` with its declared key as ``__tid``: the key itself if it is one column, else its values as text."""
    if TID in df.columns:
        return df
    if key and len(key) == 1:
        return df.withColumn(TID, F.col(key[0]))
    if key:
        return df.withColumn(TID, F.concat_ws("|", *[F.col(c).cast("string") for c in key]))
    return number_rows(df)


def number_rows(df: DataFrame) -> DataFrame:
    """Dense numbers over all columns for a relation without a key, by a range partition and offsets (no single task sorts all)."""
    cols = df.columns
    parts = df.repartitionByRange(*cols).withColumn("__p", F.spark_partition_id())
    own = parts.withColumn("__r", F.row_number().over(Window.partitionBy("__p").orderBy(*cols)))
    sizes = own.groupBy("__p").agg(F.count("*").alias("__n"))
    before = sizes.select("__p", (F.sum("__n").over(Window.orderBy("__p").rowsBetween(Window.unboundedPreceding, -1))).alias("__o"))
    return own.join(F.broadcast(before), "__p").select(*cols, (F.col("__r") + F.coalesce("__o", F.lit(0)) - 1).cast("long").alias(TID))


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def type_class(dtype: str) -> str:
    """Types that may be compared with each other share a class."""
    if dtype in ("int", "bigint", "smallint", "tinyint"):
        return "int"
    if dtype.startswith(("array", "struct", "map", "binary")):
        return "vector"
    return {"float": "float", "double": "float"}.get(dtype, "decimal" if dtype.startswith("decimal") else dtype)


# --------------------------------------------------------------------------------------
# Derived relations


def order_wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    o, c = read(spark, sf_dir, "orders"), read(spark, sf_dir, "customer")
    n, r = read(spark, sf_dir, "nation"), read(spark, sf_dir, "region")
    out = o.join(c, o.o_custkey == c.c_custkey).join(F.broadcast(n), F.col("c_nationkey") == n.n_nationkey).join(F.broadcast(r), F.col("n_regionkey") == r.r_regionkey)
    return out.select(*o.columns, "c_nationkey", "c_mktsegment", "n_name", "r_name", F.year("o_orderdate").alias("order_year"))


def noisy(df: DataFrame, key, seed: int = 7) -> DataFrame:
    """``rn``: the region name, replaced by a constant in about one row of twenty (by hash of the key)."""
    low = F.substring(F.md5(F.concat_ws("|", F.lit("noise"), F.lit(str(seed)), *key)), 1, 8) < "0ccccccc"
    return df.withColumn("rn", F.when(low, F.lit("REGION_X")).otherwise(F.col("r_name")))


def order_noisy(spark: SparkSession, sf_dir: str) -> DataFrame:
    return noisy(order_wide(spark, sf_dir), [F.col("o_orderkey").cast("string")])


def tax_like(spark: SparkSession, sf_dir: str, copies: int = 10) -> DataFrame:
    """Each tuple ``copies`` times, altered by the noise of its own key."""
    wide = order_wide(spark, sf_dir).withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(copies - 1))))
    out = noisy(wide, [F.col("o_orderkey").cast("string"), F.col("copy").cast("string")])
    return out.withColumn(TID, F.col("o_orderkey") * copies + F.col("copy"))


def doc_attrs(spark: SparkSession, sf_dir: str, labelled: bool = False) -> DataFrame:
    d, lab = read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels").select("doc_id", "quality", "toxic")
    out = d.select(
        "doc_id", F.md5("text").alias("text_hash"), F.substring("text", 1, 40).alias("pre"), F.split("text", " ")[0].alias("w1"), "lang", "source", "n_chars", F.expr("n_chars div 1000").alias("kilo")
    )
    return out.join(lab, "doc_id", "inner" if labelled else "left")


def page_attrs(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = read(spark, sf_dir, "pages")
    return p.select("page_id", F.regexp_extract("url", "^https?://([^/]+)/", 1).alias("host"), F.regexp_extract("url", "^https?://[^/]+/([a-z]{2})/", 1).alias("url_lang"), F.regexp_extract("html", '<html lang="([a-z]+)"', 1).alias("html_lang"))


def chat_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "conversations").select("conv_id", "turn", "role", F.length("text").cast("long").alias("n_chars"))


def event_attrs(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = read(spark, sf_dir, "events")
    return e.select("event_id", "ts", "user_id", "event_type", F.from_json("props", "k INT").k.alias("k"), F.to_date("ts").alias("day"))


DERIVED = {
    "order_wide": (order_wide, ["o_orderkey"]), "order_noisy": (order_noisy, ["o_orderkey"]), "tax_like": (tax_like, None), "doc_attrs": (doc_attrs, ["doc_id"]),
    "doc_labelled": (lambda s, d: doc_attrs(s, d, True), ["doc_id"]), "page_attrs": (page_attrs, ["page_id"]), "chat_turns": (chat_turns, ["conv_id", "turn"]), "event_attrs": (event_attrs, ["event_id"]),
}


def catalog(spark: SparkSession, sf_dir: str, *names: str) -> Catalog:
    """The named base or derived relations."""
    out = Catalog(spark)
    for name in names:
        if name in DERIVED:
            make, key = DERIVED[name]
            out.add(name, make(spark, sf_dir), key)
        else:
            out.add(name, read(spark, sf_dir, name), KEYS.get(name))
    return out
