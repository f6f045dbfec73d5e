"""Levelwise mining of minimal rules, sequential and as supersteps of Spark jobs.

Both walk the bodies of a head by size. A level is counted, valid bodies (support and confidence reached) become
rules and end their branch, bodies below the support threshold end theirs, and the rest grows by one predicate with
a larger number than its last, so every body is made once. A gate may veto a growth.

``mine_local`` reads evidence gathered on the driver (distinct masks, few). ``mine_supersteps`` keeps candidates
and evidence distributed: a level is one job over (round, head, body) joined with (round, mask, count).
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .support import BIG

#: Rows of evidence (distinct masks) that every task may hold.
SHARED_EVIDENCE = 200_000
#: (round, head bit, body mask) -> candidate growths that may be tried, given as bits.
Gate = Callable[[int, int, Sequence[int]], Sequence[int]]


@dataclass
class Mined:
    """A minimal rule of one round: head bit, body mask and counts."""

    round: int
    head: int
    body: int
    supp: int
    body_supp: int
    level: int

    @property
    def conf(self) -> float:
        return self.supp / self.body_supp


@dataclass
class Counters:
    """Work that does not depend on the machine."""

    candidates: int = 0
    pruned_by_support: int = 0
    pruned_by_minimality: int = 0
    pruned_by_gate: int = 0
    pruned_by_bound: int = 0
    reused: int = 0
    levels: int = 0

    def add(self, other: Counters) -> None:
        for k, v in vars(other).items():
            setattr(self, k, getattr(self, k) + v if k != "levels" else max(self.levels, v))


def bits_of(mask: int) -> list[int]:
    return [i for i in range(mask.bit_length()) if mask >> i & 1]


@dataclass
class Frontier:
    """Open bodies of one (round, head), and the bodies that are rules already."""

    open: list[int]
    rules: list[int] = field(default_factory=list)
    conf: dict[int, float] = field(default_factory=dict)


def _grow(front: Frontier, head: int, keep: list[int], space: Sequence[int], rnd: int, gate: Gate | None, work: Counters) -> None:
    out = []
    for body in keep:
        last = body.bit_length() - 1
        later = [p for p in space if p > last and p != head]
        if gate is not None and later:
            allowed = set(gate(head, body, later))
            work.pruned_by_gate += len(later) - len(allowed)
            later = [p for p in later if p in allowed]
        for p in later:
            new = body | 1 << p
            if any(r & new == r for r in front.rules):
                work.pruned_by_minimality += 1
            else:
                out.append(new)
    front.open = out


def _harvest(front: Frontier, rnd: int, head: int, level: int, counts: dict[int, tuple[int, int]], sigma: int, delta: float, work: Counters, conf_floor: float | None = None) -> tuple[list[Mined], list[int]]:
    """Rules among the open bodies, and the bodies to grow. ``conf_floor`` ends a body whose confidence fell by that much or
    more when its last predicate came in (a heuristic: it may lose rules)."""
    found, keep = [], []
    for body in front.open:
        body_supp, supp = counts.get(body, (0, 0))
        work.candidates += 1
        if supp < sigma:
            work.pruned_by_support += 1
        elif supp >= delta * body_supp:
            found.append(Mined(rnd, head, body, int(supp), int(body_supp), level))
        else:
            front.conf[body] = conf = supp / body_supp if body_supp else 0.0
            parent = body & ~(1 << body.bit_length() - 1)
            if conf_floor is None or parent not in front.conf or conf - front.conf[parent] > -conf_floor:
                keep.append(body)
    front.rules += [m.body for m in found]
    keep = [b for b in keep if not any(r & b == r for r in front.rules)]
    return found, keep


def mine_local(masks: Sequence[tuple[int, int]], heads: Sequence[int], space: Sequence[int], sigma: int, delta: float, max_len: int = 3, gate: Gate | None = None, rnd: int = 0, work: Counters | None = None, conf_floor: float | None = None) -> list[Mined]:
    """Minimal rules over evidence given as (mask, count) pairs."""
    import numpy as np

    work = work if work is not None else Counters()
    own = np.array([m for m, _ in masks], np.int64)
    num = np.array([int(n) for _, n in masks], object)
    out: list[Mined] = []
    for head in heads:
        front = Frontier([1 << p for p in space if p != head])
        if gate is not None:
            allowed = set(gate(head, 0, [p for p in space if p != head]))
            work.pruned_by_gate += len(front.open) - sum(b.bit_length() - 1 in allowed for b in front.open)
            front.open = [b for b in front.open if b.bit_length() - 1 in allowed]
        for level in range(1, max_len + 1):
            if not front.open:
                break
            work.levels = max(work.levels, level)
            counts = {}
            for b in front.open:
                hit = own & b == b
                counts[b] = (sum(num[hit]), sum(num[hit & (own >> head & 1 == 1)]))
            found, keep = _harvest(front, rnd, head, level, counts, sigma, delta, work, conf_floor)
            out += found
            _grow(front, head, keep, space, rnd, gate, work)
    return out


def evaluate_level(evidence: DataFrame, candidates: list[tuple[int, int, int]], spark: SparkSession, parts: int | None = None) -> dict[tuple[int, int, int], tuple[int, int]]:
    """(round, head, body) -> (body support, support) in one job.

    Candidates are few (a level of a pruned lattice) and are broadcast; evidence stays where it is and is summed
    before the shuffle. With ``parts`` (and evidence small enough to go to every task) the units themselves are dealt to
    that many tasks, evenly by head, and idle ones take over half of a busy one's units.
    """
    e = evidence.alias("e")
    if parts and evidence.limit(SHARED_EVIDENCE + 1).count() <= SHARED_EVIDENCE:
        dealt = balance_units([[(u, 1.0) for u in own] for own in assign_units(candidates, parts)])
        units = [(w, *u) for w, own in enumerate(dealt) for u, _ in own]
        cand = spark.createDataFrame(units, "worker int, round int, head int, body long").repartitionByRange(parts, "worker")
        sides = cand.alias("c"), F.broadcast(e)
    else:
        sides = e, F.broadcast(spark.createDataFrame(candidates, "round int, head int, body long")).alias("c")
    met = sides[0].join(sides[1], (F.col("e.round") == F.col("c.round")) & (F.col("e.mask").bitwiseAND(F.col("c.body")) == F.col("c.body")))
    holds = F.shiftright(F.col("e.mask"), 0).bitwiseAND(F.expr("shiftleft(cast(1 as bigint), c.head)")) != 0
    sums = met.groupBy("c.round", "c.head", "c.body").agg(F.sum("e.n").cast(BIG).alias("body_supp"), F.coalesce(F.sum(F.when(holds, F.col("e.n"))), F.lit(0)).cast(BIG).alias("supp"))
    return {(r["round"], r["head"], r["body"]): (int(r.body_supp), int(r.supp)) for r in sums.collect()}


def mine_supersteps(evidence: DataFrame, rounds: Sequence[int], heads: Sequence[int], space: Sequence[int], sigma: dict[int, int] | int, delta: float, max_len: int = 3, gate: Gate | None = None, work: Counters | None = None, parts: int | None = None, conf_floor: float | None = None, known: dict[tuple[int, int, int], tuple[float, float]] | None = None) -> list[Mined]:
    """Minimal rules of every round; rounds and heads share each level's job, and the driver sees counts of candidates only.

    ``known``: (round, head, body) -> (body support, support) that were counted before, as in the gate's training.
    """
    known = known or {}
    work = work if work is not None else Counters()
    spark = evidence.sparkSession
    fronts: dict[tuple[int, int], Frontier] = {}
    for r in rounds:
        for h in heads:
            first = [p for p in space if p != h]
            if gate is not None:
                allowed = set(gate(h, 0, first))
                work.pruned_by_gate += len(first) - len(allowed)
                first = [p for p in first if p in allowed]
            fronts[r, h] = Frontier([1 << p for p in first])
    out: list[Mined] = []
    for level in range(1, max_len + 1):
        cands = [(r, h, b) for (r, h), f in fronts.items() for b in f.open]
        if not cands:
            break
        work.levels = max(work.levels, level)
        fresh = [c for c in cands if c not in known]
        work.reused += len(cands) - len(fresh)
        counts = {c: known[c] for c in cands if c in known} | (evaluate_level(evidence, fresh, spark, parts) if fresh else {})
        for (r, h), f in fronts.items():
            own = {b: counts.get((r, h, b), (0, 0)) for b in f.open}
            found, keep = _harvest(f, r, h, level, own, sigma[r] if isinstance(sigma, dict) else sigma, delta, work, conf_floor)
            out += found
            _grow(f, h, keep, space, r, gate, work)
    return out


def mine_by_groups(df: DataFrame, heads: Sequence[str], attrs: Sequence[str], sigma: int, delta: float, max_len: int = 2, work: Counters | None = None) -> list[tuple[tuple[str, ...], str, int, int]]:
    """Minimal equality rules of a whole relation without evidence: each level's bodies are counted by group squares.

    All bodies of a level run as one job; a body's heads share its scan only through Spark, so use it where levels
    are short (few attributes) and the relation is far too large for evidence.
    """
    from .support import confidences

    work = work if work is not None else Counters()
    attrs = list(attrs)
    index = {a: i for i, a in enumerate(attrs)}
    fronts = {h: Frontier([1 << i for i, a in enumerate(attrs) if a != h]) for h in heads}
    out = []
    for level in range(1, max_len + 1):
        asked = [([attrs[i] for i in bits_of(b)], h) for h, f in fronts.items() for b in f.open]
        if not asked:
            break
        work.levels = level
        got = {(r.body, r["head"]): (int(r.body_supp), int(r.supp)) for r in confidences(df, asked).collect()}
        for h, f in fronts.items():
            counts = {b: got[" & ".join(attrs[i] for i in bits_of(b)), h] for b in f.open}
            found, keep = _harvest(f, 0, index.get(h, -1), level, counts, sigma, delta, work)
            out += [(tuple(attrs[i] for i in bits_of(m.body)), h, m.supp, m.body_supp) for m in found]
            _grow(f, index.get(h, -1), keep, range(len(attrs)), 0, None, work)
    return out


# --------------------------------------------------------------------------------------
# Work units


def assign_units(units: Sequence[tuple[int, int, int]], workers: int) -> list[list[tuple[int, int, int]]]:
    """Deal units (round, head, body) evenly: by head first, so that a head's units share a worker where they can."""
    out: list[list[tuple[int, int, int]]] = [[] for _ in range(workers)]
    for i, u in enumerate(sorted(units, key=lambda u: (u[1], u[0], u[2]))):
        out[i * workers // max(1, len(units))].append(u)
    return out


def balance_units(loads: list[list[tuple[object, float]]]) -> list[list[tuple[object, float]]]:
    """Move half of the busiest worker's units to an idle one while any worker is idle and another has more than one."""
    loads = [list(x) for x in loads]
    while True:
        idle = [i for i, x in enumerate(loads) if not x]
        busy = max(range(len(loads)), key=lambda i: sum(c for _, c in loads[i]), default=None)
        if not idle or busy is None or len(loads[busy]) < 2:
            return loads
        mine = sorted(loads[busy], key=lambda u: -u[1])
        loads[busy], loads[idle[0]] = mine[::2], mine[1::2]


def split_heavy_unit(df: DataFrame, attr: str, head: str, h: int) -> DataFrame:
    """One row (body_supp, supp) of ``attr -> head`` for a unit too heavy for one worker.

    Both sides of the body's heaviest predicate are cut into ``h`` parts; each of the h x h blocks counts its pairs,
    and the partial counts are added up. Only group counts cross the network.
    """
    rows = df.dropna(subset=[attr]).select(F.col(attr).alias("__k"), F.col(head).alias("__h"), F.pmod(F.xxhash64(df.columns[0]), F.lit(h)).cast("int").alias("__part"))
    fine = rows.groupBy("__k", "__h", "__part").agg(F.count("*").alias("__n"))
    others = F.explode(F.sequence(F.lit(0), F.lit(h - 1)))
    left = fine.select("__k", F.col("__h").alias("__lh"), F.col("__part").alias("__i"), F.col("__n").alias("__ln"), others.alias("__j"))
    right = fine.select("__k", F.col("__h").alias("__rh"), F.col("__part").alias("__j"), F.col("__n").alias("__rn"), others.alias("__i"))
    met = left.join(right, ["__k", "__i", "__j"])
    pairs = (F.col("__ln").cast("decimal(19,0)") * F.col("__rn").cast("decimal(19,0)")).cast(BIG)
    blocks = met.groupBy("__i", "__j").agg(F.sum(pairs).alias("b"), F.sum(F.when(F.col("__lh") == F.col("__rh"), pairs)).alias("s"))
    own = rows.agg(F.count("*").cast(BIG).alias("own"), F.count("__h").cast(BIG).alias("own_head"))
    total = blocks.agg(F.coalesce(F.sum("b"), F.lit(0)).cast(BIG).alias("b"), F.coalesce(F.sum("s"), F.lit(0)).cast(BIG).alias("s"))
    return total.crossJoin(own).select((F.col("b") - F.col("own")).cast(BIG).alias("body_supp"), (F.col("s") - F.col("own_head")).cast(BIG).alias("supp"))


def heavy_parts(supp: float, target: float) -> int:
    import math

    return max(1, math.ceil(math.sqrt(supp / max(1.0, target))))
