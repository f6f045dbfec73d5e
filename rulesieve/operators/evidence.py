"""Evidence: for every ordered pair of tuples the bit mask of the equality predicates it satisfies, as (mask, count).

Attributes whose groups are small are enumerated by equi-joins (a pair comes from the first of them that it agrees
on). Attributes with large groups are never enumerated: pairs that agree on large groups alone are counted by
inclusion and exclusion over group squares, less the enumerated ones. So no cross join is made. Inclusion and
exclusion takes 2 ** j sums for j large attributes; beyond ``MOST_LARGE`` of them (and beyond 63 attributes, the bits
of a mask) evidence is refused, and ``lattice.mine_by_groups`` counts each level by grouping sets instead.

Attributes may have any names: inside they go by their positions.
"""

from __future__ import annotations

from collections.abc import Sequence
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.catalog import TID
from .support import BIG, big

#: Pairs that enumerating one attribute may make, per row of the relation.
PAIRS_A_ROW = 64
MOST_LARGE = 8
MOST_ATTRIBUTES = 63


class TooManyAttributes(ValueError):
    """Evidence over these attributes would need quadratic work or wider masks."""


def mask_of(attrs: Sequence[str], left: str = "l", right: str = "r") -> Column:
    out = F.lit(0).cast("long")
    for i, a in enumerate(attrs):
        out = out.bitwiseOR(F.when(F.col(f"{left}.`{a}`") == F.col(f"{right}.`{a}`"), F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long")))
    return out


def agreeing_pairs(df: DataFrame, attrs: Sequence[str], by: Sequence[str] = ()) -> dict[str, int]:
    """Ordered pairs that agree on each attribute (within equal ``by``); one pass over an exploded (attribute, value) view."""
    keys = [F.col(b).alias(f"__b{i}") for i, b in enumerate(by)]
    items = df.select(*keys, F.explode(F.array(*[F.struct(F.lit(i).alias("__a"), F.col(a).cast("string").alias("__v")) for i, a in enumerate(attrs)])).alias("__x"))
    groups = items.select(*[f"__b{i}" for i in range(len(by))], "__x.__a", "__x.__v").filter("__v is not null").groupBy(*[f"__b{i}" for i in range(len(by))], "__a", "__v").agg(F.count("*").alias("__n"))
    found = groups.groupBy("__a").agg(F.sum((big("__n") * (big("__n") - 1)).cast(BIG)).alias("__pairs")).collect()
    return {a: 0 for a in attrs} | {attrs[r["__a"]]: int(r["__pairs"] or 0) for r in found}


def split_attributes(df: DataFrame, attrs: Sequence[str], by: Sequence[str] = (), pairs_a_row: int = PAIRS_A_ROW) -> tuple[list[str], list[str]]:
    """Attributes with few and with many agreeing pairs."""
    sizes = agreeing_pairs(df, attrs, by)
    budget = pairs_a_row * max(1, df.count())
    return [a for a in attrs if sizes[a] <= budget], [a for a in attrs if sizes[a] > budget]


def evidence(df: DataFrame, attrs: Sequence[str], by: Sequence[str] = (), split: tuple[list[str], list[str]] | None = None) -> DataFrame:
    """(by..., mask, n) over the ordered pairs of different tuples of ``df`` (within equal ``by``); bit i is ``attrs[i]``."""
    attrs, by = list(attrs), list(by)
    if len(attrs) > MOST_ATTRIBUTES:
        raise TooManyAttributes(f"a mask has {MOST_ATTRIBUTES} bits, not {len(attrs)}")
    if set(by) & {"mask", "n"}:
        raise ValueError("the result has columns mask and n of its own")
    small, large = split or split_attributes(df, attrs, by)
    if len(large) > MOST_LARGE:
        raise TooManyAttributes(f"{len(large)} attributes have large groups, and {MOST_LARGE} may")
    at = {a: f"__a{i}" for i, a in enumerate(attrs)}
    keys, cols = [f"__b{i}" for i in range(len(by))], [f"__a{i}" for i in range(len(attrs))]
    rows = df.select(*[F.col(b).alias(k) for b, k in zip(by, keys)], F.col(TID).alias("__t"), *[F.col(a).alias(at[a]) for a in attrs])
    met = None
    for k, a in enumerate(at[x] for x in small):
        left, right = rows.filter(F.col(a).isNotNull()).alias("l"), rows.filter(F.col(a).isNotNull()).alias("r")
        cond = (F.col(f"l.{a}") == F.col(f"r.{a}")) & (F.col("l.__t") != F.col("r.__t"))
        for b in keys:
            cond = cond & (F.col(f"l.{b}") == F.col(f"r.{b}"))
        pairs = left.join(right, cond)
        for earlier in (at[x] for x in small[:k]):  # counted with the first attribute they agree on
            pairs = pairs.filter(~F.coalesce(F.col(f"l.{earlier}") == F.col(f"r.{earlier}"), F.lit(False)))
        one = pairs.select(*[F.col(f"l.{b}").alias(b) for b in keys], mask_of(cols).alias("__mask"))
        met = one if met is None else met.unionByName(one)
    listed = met.groupBy(*keys, "__mask").agg(F.count("*").cast(BIG).alias("__n")) if met is not None else None
    # at_least[U]: pairs that agree on all of U, for every subset U of the large attributes, by grouping sets over their
    # signatures. Exactly T: sum over supersets U of T of (-1)^|U - T| at_least[U].
    wide = [at[a] for a in large]
    bits = {at[a]: 1 << attrs.index(a) for a in large}
    subsets = [c for k in range(len(wide) + 1) for c in combinations(wide, k)]
    sigs = rows.groupBy(*keys, *wide).agg(F.count("*").alias("__c"))
    if wide:
        sets = sigs.groupingSets([[F.col(x) for x in (*keys, *u)] for u in subsets], *[F.col(x) for x in (*keys, *wide)])
        sums = sets.agg(F.sum("__c").alias("__c"), *[F.grouping(a).alias(f"__g{a}") for a in wide])
        mask = F.lit(0).cast("long")
        for a in wide:  # a null agrees with nothing
            sums = sums.filter((F.col(f"__g{a}") == 1) | F.col(a).isNotNull())
            mask = mask + F.when(F.col(f"__g{a}") == 0, F.lit(bits[a]).cast("long")).otherwise(F.lit(0).cast("long"))
        at_least = sums.groupBy(*keys, mask.alias("__u")).agg(F.sum((big("__c") * (big("__c") - 1)).cast(BIG)).alias("__p"))
    else:
        at_least = sigs.groupBy(*keys, F.lit(0).cast("long").alias("__u")).agg(F.sum((big("__c") * (big("__c") - 1)).cast(BIG)).alias("__p"))
    signs = [(sum(bits[a] for a in u), sum(bits[a] for a in t), (-1) ** (len(u) - len(t))) for u in subsets for k in range(len(u) + 1) for t in combinations(u, k)]
    table = df.sparkSession.createDataFrame(signs, "__u long, __mask long, __sign int")  # 3 ** len(large) rows at most
    terms = at_least.join(F.broadcast(table), "__u").select(*keys, "__mask", (F.col("__p") * F.col("__sign")).cast(BIG).alias("__n"))
    if listed is not None:
        big_part = F.col("__mask").bitwiseAND(F.lit(sum(bits.values())).cast("long"))
        terms = terms.unionByName(listed.select(*keys, big_part.alias("__mask"), (-F.col("__n")).cast(BIG).alias("__n")))
    folded = terms.groupBy(*keys, "__mask").agg(F.sum("__n").cast(BIG).alias("__n"))
    out = folded if listed is None else folded.unionByName(listed)
    out = out.groupBy(*keys, "__mask").agg(F.sum("__n").cast(BIG).alias("__n")).filter("__n > 0")
    return out.select(*[F.col(k).alias(b) for b, k in zip(by, keys)], F.col("__mask").alias("mask"), F.col("__n").alias("n"))


def evidence_all_pairs(df: DataFrame, attrs: Sequence[str], most_rows: int = 20_000) -> DataFrame:
    """The same by comparing all pairs, as evidence-set miners do; beyond ``most_rows`` rows all pairs are counted by
    ``evidence``, which gives the same rows without a cross join."""
    if df.count() > most_rows:
        return evidence(df, attrs)
    cols = [f"__a{i}" for i in range(len(attrs))]
    rows = df.select(F.col(TID).alias("__t"), *[F.col(a).alias(c) for a, c in zip(attrs, cols)])
    met = rows.alias("l").crossJoin(rows.alias("r")).filter("l.__t <> r.__t")
    return met.groupBy(mask_of(cols).alias("mask")).agg(F.count("*").cast(BIG).alias("n"))


def support_of(masks: DataFrame, body: int) -> DataFrame:
    """One row ``supp``: pairs whose mask contains ``body``."""
    return masks.filter(F.col("mask").bitwiseAND(F.lit(body).cast("long")) == body).agg(F.coalesce(F.sum("n"), F.lit(0)).cast(BIG).alias("supp"))
