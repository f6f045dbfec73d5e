"""Discovery of collective rules: any number of tuple variables over any number of relations.

The predicate space holds comparisons of equal and of different attributes, equal and unequal, constants, and Boolean
pair models, between any two variables. Bodies grow level by level from the head's variables outwards, so every body is
linked to its head; bodies that are the same up to the names of their variables are counted once. Counting goes through
``SupportPlanner``; a level's candidates run as few jobs, and plain equality bodies of one relation as one scan.

Samples are drawn from all relations together: tuples of different relations that a link predicate joins are
neighbours, so a walk crosses from one relation into the next and keeps what belongs together.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Sequence
from dataclasses import dataclass, field
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import AttrCmp, ConstCmp, ModelCmp, Predicate, Rule, canonical
from ..operators import reasoning as R
from ..operators import sampling as S
from ..operators.constants import frequent_constants
from ..operators.lattice import Counters
from ..operators.support import SupportPlanner, confidences, threshold
from ..sources.catalog import TID, Catalog, type_class
from .discover import DiscoveryConfig, RunReport

Atoms = tuple[tuple[str, str], ...]
#: Attributes of two relations that may be compared: ((relation, attribute), (relation, attribute)).
Link = tuple[tuple[str, str], tuple[str, str]]
#: Rules measured by one job.
RULES_A_JOB = 12


@dataclass(frozen=True)
class Space:
    """What bodies are made of."""

    attrs: dict[str, Sequence[str]]
    links: Sequence[Link] = ()  # between relations; none: all attributes of comparable types
    ops: tuple[str, ...] = ("=",)
    cross: bool = False  # different attributes of one relation
    models: Sequence[tuple[str, str, str, str, str]] = ()  # (model, relation, attribute, relation, attribute)
    constants: float | None = None  # least share of a constant


def predicates(cat: Catalog, atoms: Atoms, space: Space) -> list[Predicate]:
    """The predicate space of the variables, in a fixed order."""
    kinds = {r: {a: type_class(t) for a, t in cat.attributes(r).items()} for _, r in atoms}
    ends = {frozenset(x) for x in space.links}
    out: list[Predicate] = []
    for (u, ru), (v, rv) in combinations(atoms, 2):
        for a in space.attrs.get(ru, ()):
            for b in space.attrs.get(rv, ()):
                if kinds[ru][a] != kinds[rv][b] or kinds[ru][a] in ("vector", "float"):
                    continue
                if ru == rv and (a == b or space.cross) or ru != rv and (not ends or frozenset([(ru, a), (rv, b)]) in ends):
                    out += [AttrCmp(u, a, v, b, op) for op in space.ops]
        for model, ra, a, rb, b in space.models:
            out += [ModelCmp(model, x, a, y, b) for x, rx, y, ry in ((u, ru, v, rv), (v, rv, u, ru)) if (rx, ry) == (ra, rb) and (ra != rb or x < y)]
    if space.constants is not None:
        for rel in dict.fromkeys(r for _, r in atoms):
            common = frequent_constants(cat[rel], list(space.attrs.get(rel, ())), space.constants).collect()
            types = dict(cat[rel].dtypes)
            out += [ConstCmp(v, c.attr, int(c.value) if type_class(types[c.attr]) == "int" else c.value) for v, r in atoms if r == rel for c in common]
    return sorted(set(out), key=str)


def rule_of(atoms: Atoms, body: Iterable[Predicate], head: Predicate) -> Rule:
    """The rule over the variables that its predicates name."""
    named = {v for p in [*body, head] for v in p.vars}
    return Rule(tuple(x for x in atoms if x[0] in named), frozenset(body), head)


def against(p: Predicate, q: Predicate) -> bool:
    """Whether two predicates say the same or the opposite of the same terms."""
    return isinstance(p, AttrCmp) and isinstance(q, AttrCmp) and (p.left, p.la, p.right, p.ra) == (q.left, q.la, q.right, q.ra) or isinstance(p, ConstCmp) and isinstance(q, ConstCmp) and (p.var, p.attr) == (q.var, q.attr)


def growths(body: frozenset, head: Predicate, space: Sequence[Predicate]) -> list[frozenset]:
    """Bodies with one predicate more that touches a variable of the rule."""
    reached = {v for p in [*body, head] for v in p.vars}
    return [body | {p} for p in space if set(p.vars) & reached and not any(p == q or against(p, q) for q in [*body, head])]


def measure(planner: SupportPlanner, rules: Sequence[Rule]) -> dict[Rule, tuple[int, int]]:
    """(support, body support) of each rule; plain equality rules of one relation by one scan, the others in batches."""
    out: dict[Rule, tuple[int, int]] = {}
    plain: dict[str, list[Rule]] = {}
    rest = []
    for r in rules:
        easy = len(r.atoms) == 2 and len({x for _, x in r.atoms}) == 1 and planner.mode == "ordered" and r.body and all(isinstance(p, AttrCmp) and p.op == "=" and p.la == p.ra and len(set(p.vars)) == 2 for p in [*r.body, r.head])
        plain.setdefault(r.atoms[0][1], []).append(r) if easy else rest.append(r)
    for rel, own in plain.items():
        asked = {(" & ".join(sorted(p.la for p in r.body)), r.head.la): r for r in own}
        for row in confidences(planner.cat[rel], [(b.split(" & "), h) for b, h in asked]).collect():
            out[asked[row.body, row["head"]]] = int(row.supp), int(row.body_supp)
    for i in range(0, len(rest), RULES_A_JOB):
        job = None
        for k, r in enumerate(rest[i : i + RULES_A_JOB]):
            one = planner.measure(r).select(F.lit(k).alias("k"), "supp", "body_supp")
            job = one if job is None else job.unionByName(one)
        for row in job.collect():
            out[rest[i + row.k]] = int(row.supp), int(row.body_supp)
    return out


@dataclass
class MinedRules:
    """Minimal rules with (support, body support), in canonical form."""

    rules: dict[Rule, tuple[int, int]] = field(default_factory=dict)
    work: Counters = field(default_factory=Counters)


def mine(planner: SupportPlanner, atoms: Atoms, heads: Sequence[Predicate], space: Sequence[Predicate], sigma: Callable[[Predicate], int], delta: float, max_len: int = 3, gate: Callable[[frozenset, Predicate, Predicate], bool] | None = None) -> MinedRules:
    """Minimal rules with support and confidence reached, heads together level by level."""
    out = MinedRules()
    fronts: dict[Predicate, list[frozenset]] = {h: [frozenset()] for h in heads}
    seen: set[str] = set()
    valid: set[str] = set()
    for level in range(1, max_len + 1):
        asked: dict[Rule, list[tuple[Predicate, frozenset]]] = {}
        for head, front in fronts.items():
            for body in front:
                for new in growths(body, head, space):
                    if gate is not None and not gate(body, next(iter(new - body)), head):
                        out.work.pruned_by_gate += 1
                        continue
                    rule = canonical(rule_of(atoms, new, head))
                    if str(rule) in seen:
                        continue
                    seen.add(str(rule))
                    if any(str(canonical(rule_of(atoms, some, head))) in valid for k in range(1, level) for some in combinations(new, k)):
                        out.work.pruned_by_minimality += 1
                        continue
                    asked.setdefault(rule, []).append((head, new))
        if not asked:
            break
        out.work.levels = level
        counts = measure(planner, list(asked))
        fronts = {h: [] for h in heads}
        for rule, where in asked.items():
            supp, body_supp = counts[rule]
            out.work.candidates += 1
            if supp < sigma(rule.head):
                out.work.pruned_by_support += 1
            elif supp >= delta * body_supp:
                out.rules[rule] = supp, body_supp
                valid.add(str(rule))
            else:
                for head, body in where:
                    fronts[head].append(body)
    return out


# --------------------------------------------------------------------------------------
# Samples of several relations


def unified(cat: Catalog, space: Space) -> tuple[DataFrame, list[str]]:
    """All tuples in one table (``__tid`` is relation|tuple id), and its columns: linked attributes share one."""
    ends = [(r, a) for r, names in space.attrs.items() for a in names]
    top = {e: e for e in ends}

    def root(e):
        while top[e] != e:
            e = top[e]
        return e

    for a, b in space.links:
        top[root(a)] = root(b)
    groups = sorted({root(e) for e in ends})
    number = {g: f"k{i}" for i, g in enumerate(groups)}
    out = None
    for rel, names in space.attrs.items():
        cols = {number[root((rel, a))]: a for a in names}
        one = cat[rel].select(F.concat(F.lit(f"{rel}|"), F.col(TID).cast("string")).alias(TID), *[(F.col(cols[c]).cast("string") if c in cols else F.lit(None).cast("string")).alias(c) for c in number.values()])
        out = one if out is None else out.unionByName(one)
    return out, list(number.values())


def sampled(cat: Catalog, space: Space, cfg: DiscoveryConfig, rounds: int) -> list[Catalog]:
    """A catalog of sampled relations for each round; walks cross relations by their links."""
    whole, columns = unified(cat, space)
    if cfg.sampler == "uniform":
        picks = None
        for r in range(rounds):
            one = S.uniform_sample(whole, "all", cfg.ratio, cfg.seed + r).select(F.lit(r).alias("round"), F.col(TID).alias("tid"))
            picks = one if picks is None else picks.unionByName(one)
    elif cfg.sampler == "bfs":
        picks = S.bfs_sample(whole, columns, cfg.ratio, length=cfg.length, seed=cfg.seed, rounds=rounds, max_degree=cfg.max_degree)
    else:
        picks = S.walk_sample(whole, columns, cfg.ratio, length=cfg.length, stop=cfg.stop, seed=cfg.seed, rounds=rounds)
    picks = S.cut(picks.select("round", F.substring_index("tid", "|", 1).alias("rel"), F.expr("substring(tid, instr(tid, '|') + 1)").alias("own")))
    out = []
    for r in range(rounds):
        part = Catalog(cat.spark)
        for rel in space.attrs:
            own = picks.filter((F.col("round") == r) & (F.col("rel") == rel)).select(F.col("own").alias("__own"))
            part.relations[rel] = cat[rel].join(own, F.col(TID).cast("string") == F.col("__own"), "left_semi")
        out.append(part)
    return out


@dataclass
class Collective:
    """Rules that hold on all data, their counts, their cover, and what finding them took."""

    rules: list[Rule]
    measured: dict[Rule, tuple[int, int]]
    cover: list[Rule]
    report: RunReport


def least_support(cat: Catalog, ratio: float) -> Callable[[Predicate, dict[str, str]], int]:
    """The support threshold of a head: a ratio of the pairs (or tuples) of its relations."""
    sizes = {rel: df.count() for rel, df in cat.relations.items()}

    def least(head: Predicate, relation: dict[str, str]) -> int:
        own = [sizes[relation[v]] for v in dict.fromkeys(head.vars)]
        return threshold(ratio, *own) if len(own) == 2 else threshold(ratio, own[0])

    return least


def discover_collective(cat: Catalog, atoms: Atoms, heads: Sequence[Predicate], space: Space, cfg: DiscoveryConfig | None = None, stores: dict[str, DataFrame] | None = None, max_len: int = 3) -> Collective:
    """Sample all relations, mine each round, unite, validate on all data, and take a cover.

    ``cfg.sampler=None`` mines all data. Pair stores are given for all data; a round reads what of them it sampled.
    """
    cfg = cfg or DiscoveryConfig()
    rep = RunReport()
    with rep.phase("space"):
        preds = predicates(cat, atoms, space)
    whole = SupportPlanner(cat, stores)
    relation = {v: r for r in space.attrs for v in [*(f"{r}_{i}" for i in range(len(atoms))), *(v for v, x in atoms if x == r)]}

    def run(part: Catalog, delta: float) -> MinedRules:
        least = least_support(part, cfg.sigma)
        return mine(SupportPlanner(part, stores), atoms, heads, preds, lambda h: least(h, relation), delta, max_len)

    if cfg.sampler is None:
        with rep.phase("mine"):
            got = run(cat, cfg.delta)
        rep.work.add(got.work)
        measured = got.rules
        rep.mined = len(measured)
    else:
        with rep.phase("sample"):
            rounds = sampled(cat, space, cfg, cfg.rounds or 1)
            rep.sampled = sum(df.count() for part in rounds for df in part.relations.values())
        delta = S.sample_delta(cfg.delta, cfg.eps)
        found: dict[Rule, None] = {}
        with rep.phase("mine"):
            for part in rounds:
                got = run(part, delta)
                rep.work.add(got.work)
                found |= dict.fromkeys(got.rules)
        rep.mined = len(found)
        with rep.phase("validate"):
            least = least_support(cat, cfg.sigma)
            measured = {r: (s, b) for r, (s, b) in measure(whole, sorted(found, key=str)).items() if s >= least(r.head, relation) and b and s >= cfg.delta * b}
    rules = _minimal(measured)
    rep.valid = len(rules)
    with rep.phase("cover"):
        cover = R.cover(rules)
    rep.meets_alpha = rep.mined == 0 or rep.valid / rep.mined >= cfg.alpha
    return Collective(sorted(rules, key=str), measured, cover, rep)


def _minimal(rules: Iterable[Rule]) -> list[Rule]:
    """Rules of which no smaller body, under any naming of variables, is among the rules."""
    known = {str(r) for r in rules}
    return [r for r in rules if not any(str(canonical(rule_of(r.atoms, some, r.head))) in known for k in range(1, len(r.body)) for some in combinations(r.body, k))]
