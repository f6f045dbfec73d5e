"""Boolean pair models: a blocker that proposes pairs, a scorer, and a threshold; results are kept as a pair store.

A store has one row (model, ltid, rtid, score) for each pair that passes, in both directions for symmetric models. A value
store has (model, lkey, rkey, score) instead: pairs of distinct values (by md5, a value with itself included) that the
support planner meets with groups of tuples, so copies are not expanded to pairs.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.catalog import TID, Catalog
from .similar import similar_texts


@dataclass(frozen=True)
class PairModel:
    """``block`` gives a column (or an array column with ``many``) that both tuples of a candidate pair share.

    Where no column can say it, ``meet`` gives the candidates (a, b) of two frames of distinct values a and b.
    """

    name: str
    block: Callable[[Column], Column] | None
    score: Callable[[Column, Column], Column]
    threshold: float
    many: bool = False
    symmetric: bool = True
    meet: Callable[[DataFrame, DataFrame], DataFrame] | None = None
    values: Callable[[DataFrame, str, tuple[str, ...]], DataFrame] | None = None  # (lkey, rkey, score) of a relation's values


def tokens(c: Column) -> Column:
    return F.array_distinct(F.split(F.lower(c), " "))


def jaccard(a: Column, b: Column) -> Column:
    x, y = tokens(a), tokens(b)
    return F.try_divide(F.size(F.array_intersect(x, y)).cast("double"), F.size(F.array_union(x, y)).cast("double"))


def edit_similarity(a: Column, b: Column) -> Column:
    """Minus the edit distance, so that larger is nearer."""
    return -F.levenshtein(a, b).cast("double")


def cosine(a: Column, b: Column) -> Column:
    x, y = a.cast("array<double>"), b.cast("array<double>")
    dot = lambda p, q: F.aggregate(F.zip_with(p, q, lambda u, v: u * v), F.lit(0.0), lambda s, v: s + v)
    return F.try_divide(dot(x, y), F.sqrt(dot(x, x)) * F.sqrt(dot(y, y)))


def text_model(threshold: float = 0.5, block_chars: int = 20) -> PairModel:
    """Token Jaccard within blocks of equal leading characters."""
    return PairModel(f"jaccard@{threshold}", lambda c: F.substring(c, 1, block_chars), jaccard, threshold)


def prefix_candidates(a: DataFrame, b: DataFrame, threshold: float) -> DataFrame:
    """Pairs of texts (a, b) that hold all whose token Jaccard is at least ``threshold`` (above zero).

    Tokens are ordered from rare to frequent; two such texts share one of their first n - ceil(threshold n) + 1 tokens,
    n being a text's own number, and the first token that they share leaves room for enough others.
    """

    def listed(df: DataFrame, c: str) -> DataFrame:
        return df.select(F.md5(c).alias("id"), tokens(F.col(c)).alias("ts")).select("id", F.size("ts").alias("n"), F.explode("ts").alias("t"))

    x, y = listed(a, "a"), listed(b, "b")
    often = x.select("t").unionAll(y.select("t")).groupBy("t").agg(F.count("*").alias("f"))

    def first(df: DataFrame, side: str) -> DataFrame:
        order = df.join(often, "t").groupBy("id", "n").agg(F.sort_array(F.collect_list(F.struct("f", "t"))).alias("ts"))
        most = F.col("n") - F.ceil(F.col("n") * threshold - 1e-9) + 1
        rows = order.select("id", "n", F.posexplode(F.slice("ts", F.lit(1), most.cast("int"))).alias("at", "x"))
        return rows.select(F.col("id").alias(f"{side}id"), F.col("n").alias(f"{side}n"), (F.col("n") - F.col("at") - 1).alias(f"{side}left"), F.col("x.t").alias("t"))

    enough = F.col("an") + F.col("bn")
    met = first(x, "a").join(first(y, "b"), "t").filter(F.least("an", "bn") >= F.greatest("an", "bn") * threshold - 1e-9)
    met = met.filter(1 + F.least("aleft", "bleft") >= enough * (threshold / (1 + threshold)) - 1e-9).select("aid", "bid").distinct()
    return met.join(a.select(F.md5("a").alias("aid"), "a"), "aid").join(b.select(F.md5("b").alias("bid"), "b"), "bid").select("a", "b")


def jaccard_model(threshold: float = 0.5) -> PairModel:
    """Token Jaccard of all pairs of texts, wherever they differ."""
    return PairModel(f"jaccard@{threshold}", None, jaccard, threshold, meet=lambda a, b: prefix_candidates(a, b, threshold), values=lambda df, a, within: similar_texts(df, a, threshold, within))


def edit_model(most: int = 1) -> PairModel:
    """Edit distance of at most ``most``, blocked by pigeonhole pieces: one of ``most`` + 1 pieces of either text stays."""

    def grams(c: Column) -> Column:
        n = F.length(c)
        out = []
        for i in range(most + 1):
            for size in range(-most, most + 1):  # pieces are cut by own length; lengths differ by up to ``most``
                m = n + size
                start, end = F.floor(m * i / (most + 1)), F.floor(m * (i + 1) / (most + 1))
                for shift in range(-most, most + 1):
                    out.append(F.concat_ws("|", F.lit(i), m.cast("string"), F.substring(c, (start + shift + 1).cast("int"), (end - start).cast("int"))))
        return F.array_distinct(F.array(*out))

    return PairModel(f"edit@{most}", grams, edit_similarity, -float(most), many=True)


def link_score(a: Column, b: Column) -> Column:
    """Agreement of two location keys."""
    return (a == b).cast("double")


def link_model() -> PairModel:
    return PairModel("link@1", lambda c: c, link_score, 1.0)


def logistic_model(weights: tuple[float, float] = (-2.0, 6.0), threshold: float = 0.5, block_chars: int = 20) -> PairModel:
    """A seeded matcher: a logistic link over token Jaccard within blocks."""
    return PairModel(f"match@{threshold}", lambda c: F.substring(c, 1, block_chars), lambda a, b: 1 / (1 + F.exp(-(F.lit(weights[0]) + F.lit(weights[1]) * jaccard(a, b)))), threshold)


def model_pairs(cat: Catalog, model: PairModel, left: tuple[str, str], right: tuple[str, str] | None = None, *, keep: tuple[str, ...] = (), where: Column | None = None) -> DataFrame:
    """Pair store of ``model`` on (relation, attribute) of either side. Equal values are scored once and expanded.

    Candidates come from an equi-join on the block key, or from the model's own filter; a pair that meets in several
    blocks counts once.
    """
    right = right or left
    values = lambda side, a: cat[side[0]].filter(F.col(side[1]).isNotNull()).select(F.col(side[1]).alias(a)).distinct()
    a, b = values(left, "a"), values(right, "b")
    blocks = lambda df, c: df.select(c, (F.explode(model.block(F.col(c))) if model.many else model.block(F.col(c))).alias("k"))
    met = model.meet(a, b) if model.meet else blocks(a, "a").join(blocks(b, "b"), "k").select("a", "b")
    if model.many:
        met = met.distinct()
    scored = met.select("a", "b", model.score(F.col("a"), F.col("b")).alias("score")).filter(F.col("score") >= model.threshold)
    one = cat[left[0]].select(F.col(TID).alias("ltid"), F.col(left[1]).alias("a"))
    two = cat[right[0]].select(F.col(TID).alias("rtid"), F.col(right[1]).alias("b"))
    out = scored.join(one, "a").join(two, "b").select(F.lit(model.name).alias("model"), "ltid", "rtid", "score")
    return out.filter(F.col("ltid") != F.col("rtid")) if left[0] == right[0] else out


def value_pairs(cat: Catalog, model: PairModel, side: tuple[str, str], within: tuple[str, ...] = ()) -> DataFrame:
    """Value store of ``model`` on one relation's attribute: pairs of its distinct values.

    ``within``: attributes on which every rule that reads the store asks both tuples to agree; only values that occur
    with equal ones are then compared.
    """
    df, attr = cat[side[0]], side[1]
    if model.values:
        got = model.values(df, attr, within)
    else:
        some = df.filter(F.col(attr).isNotNull()).select(F.col(attr).alias("a"), *[F.col(w).alias(f"__w{i}") for i, w in enumerate(within)]).distinct()
        blocks = some.withColumn("k", F.explode(model.block(F.col("a"))) if model.many else model.block(F.col("a")))
        on = ["k", *[f"__w{i}" for i in range(len(within))]]
        met = blocks.join(blocks.withColumnRenamed("a", "b"), on).select("a", "b").distinct()
        key = lambda c: F.md5(F.col(c).cast("string"))
        got = met.select(key("a").alias("lkey"), key("b").alias("rkey"), model.score(F.col("a"), F.col("b")).alias("score")).filter(F.col("score") >= model.threshold)
    return got.select(F.lit(model.name).alias("model"), "lkey", "rkey", "score")


def vector_pairs(vectors: DataFrame, threshold: float, *, same_label: bool = True) -> DataFrame:
    """(ltid, rtid, score) of vectors of one label whose cosine is at least ``threshold``; blocks are the labels."""
    v = vectors.select(F.col("vec_id").alias("id"), "label", F.col("embedding").cast("array<double>").alias("e"))
    a, b = v.select(F.col("id").alias("ltid"), "label", F.col("e").alias("x")), v.select(F.col("id").alias("rtid"), "label", F.col("e").alias("y"))
    met = a.join(b, "label") if same_label else a.crossJoin(b.drop("label"))
    return met.filter("ltid <> rtid").select("ltid", "rtid", cosine(F.col("x"), F.col("y")).alias("score")).filter(F.col("score") >= threshold)


#: Vectors of one block, and rows of it that are multiplied at once.
BLOCK_VECTORS, ROWS_AT_ONCE = 8_192, 1_024


def count_vector_pairs(vectors: DataFrame, threshold: float) -> DataFrame:
    """One row ``supp``: as many pairs as ``vector_pairs`` lists, by matrix products of blocks of one label's vectors.

    A vector goes to each block of its label once and not to each of its pairs. Null and zero vectors and those with null
    components pair with nothing, nor do vectors of different lengths.
    """
    e = F.col("embedding").cast("array<double>")
    v = vectors.select(F.col("vec_id").alias("id"), "label", e.alias("e")).filter("id is not null and label is not null and e is not null and not exists(e, x -> x is null)").withColumn("dim", F.size("e"))
    sizes = v.groupBy("label", "dim").agg(F.ceil(F.count("*") / BLOCK_VECTORS).cast("int").alias("blocks"))
    own = v.join(sizes, ["label", "dim"]).withColumn("own", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    dealt = own.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).select("label", "dim", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "id", "e")

    def count(key: tuple, rows: pa.Table) -> pa.Table:
        (_, dim, i, j) = (k.as_py() for k in key)
        rows = rows.combine_chunks()
        x = rows.column("e").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(rows.num_rows, dim)
        block = rows.column("own").to_numpy()
        ids = np.unique(rows.column("id").to_numpy(zero_copy_only=False), return_inverse=True)[1]
        norms = np.sqrt((x * x).sum(axis=1))
        left, right = (np.flatnonzero(block == k) for k in (i, j))
        n = 0
        with np.errstate(all="ignore"):
            for k in range(0, len(left), ROWS_AT_ONCE):
                a = left[k : k + ROWS_AT_ONCE]
                size = norms[a][:, None] * norms[right][None, :]
                n += int(((size != 0) & ~((x[a] @ x[right].T) / size < threshold) & (ids[a][:, None] != ids[right][None, :])).sum())  # not a number is the largest, as in SQL
        return pa.table({"n": pa.array([n if i == j else 2 * n], pa.int64())})

    got = dealt.groupBy("label", "dim", "i", "j").applyInArrow(count, "n long")
    return got.agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("supp"))
