"""Baselines: miners that build the full evidence set, and brute force for tests."""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .evidence import evidence_all_pairs
from .support import BIG


def minimal_hitting_sets(universe: int, sets: Iterable[int], max_size: int) -> list[int]:
    """Minimal predicate sets (bit masks) that share a bit with every set; depth first over the sets not yet hit."""
    sets = sorted(set(sets), key=lambda s: (s.bit_count(), s))
    found: list[int] = []

    def go(chosen: int, banned: int, left: list[int]) -> None:
        if any(f & chosen == f for f in found):
            return
        if not left:
            found.append(chosen)
            return
        if chosen.bit_count() >= max_size:
            return
        first = left[0] & ~banned
        bit = 1
        seen = 0
        while bit <= universe:
            if first & bit:
                go(chosen | bit, banned | seen, [s for s in left if not s & bit])
                seen |= bit
            bit <<= 1

    go(0, 0, sets)
    return sorted(f for f in found if not any(g != f and g & f == g for g in found))


def denial_constraints(masks: Sequence[tuple[int, int]], m: int, max_size: int = 3, approx: float = 0.0) -> list[int]:
    """Minimal predicate sets over m equalities (bits 0..m-1) and their negations (bits m..2m-1) that no pair satisfies together.

    A pair's evidence holds one of p and not-p for each attribute; a constraint forbids a set iff the set meets the
    complement of every evidence. ``approx`` forgives that share of the pairs, rarest evidence first.
    """
    full = (1 << m) - 1
    rows = sorted(((mask | ((full & ~mask) << m), int(n)) for mask, n in masks), key=lambda x: x[1])
    allowed = approx * sum(n for _, n in rows)
    while rows and rows[0][1] <= allowed:
        allowed -= rows[0][1]
        rows.pop(0)
    universe = (1 << 2 * m) - 1
    out = minimal_hitting_sets(universe, [universe & ~e for e, _ in rows], max_size)
    return [c for c in out if not c & (c >> m) & full]  # p and not-p together say nothing


def as_rule(constraint: int, m: int) -> list[tuple[int, int]]:
    """(body mask, head bit) of the equality rules that a constraint with exactly one negation stands for."""
    full = (1 << m) - 1
    neg, pos = constraint >> m & full, constraint & full
    return [(pos, neg.bit_length() - 1)] if neg.bit_count() == 1 else []


def mine_dc_evidence(df: DataFrame, attrs: Sequence[str], max_size: int = 3, approx: float = 0.0, most_rows: int = 20_000) -> list[int]:
    """Denial constraints of one relation from the evidence of all pairs; the cost does not depend on thresholds."""
    rows = [(r["mask"], int(r.n)) for r in evidence_all_pairs(df, attrs, most_rows).collect()]
    return denial_constraints(rows, len(attrs), max_size, approx)


def mine_rules_evidence(df: DataFrame, attrs: Sequence[str], heads: Sequence[str], constants: Sequence[tuple[str, str]] = (), sigma: int = 1, delta: float = 1.0, max_len: int = 2, most_rows: int = 20_000) -> list[tuple[tuple[str, ...], str, int, int]]:
    """Rules of one relation from all-pairs evidence with constant predicates added as bits of their own.

    A constant predicate (attr, value) is a bit that holds if both tuples have the value. Thresholds are applied
    only after the evidence is complete.
    """
    wide = df
    names = list(attrs)
    for a, v in constants:
        name = f"{a}={v}"
        wide = wide.withColumn(name, F.when(F.col(a).cast("string") == v, F.lit(v)))
        names.append(name)
    rows = [(r["mask"], int(r.n)) for r in evidence_all_pairs(wide.toDF(*[c.replace(".", "_") for c in wide.columns]), names, most_rows).collect()]
    out = []
    for h in heads:
        hb = names.index(h)
        rules: list[int] = []
        for k in range(1, max_len + 1):
            for c in combinations([i for i in range(len(names)) if i != hb], k):
                body = sum(1 << i for i in c)
                if any(r & body == r for r in rules):
                    continue
                n = sum(x for m, x in rows if m & body == body)
                s = sum(x for m, x in rows if m & body == body and m >> hb & 1)
                if s >= sigma and n and s >= delta * n:
                    rules.append(body)
                    out.append((tuple(names[i] for i in c), h, s, n))
    return out


def brute_force(df: DataFrame, attrs: Sequence[str], heads: Sequence[str], sigma: int, delta: float, max_len: int = 2, most_rows: int = 20_000) -> list[tuple[tuple[str, ...], str, int, int]]:
    """All minimal equality rules by all pairs and all bodies."""
    return mine_rules_evidence(df, attrs, heads, (), sigma, delta, max_len, most_rows)


def evidence_size(masks: DataFrame) -> DataFrame:
    return masks.agg(F.count("*").alias("distinct_masks"), F.sum("n").cast(BIG).alias("pairs"))


