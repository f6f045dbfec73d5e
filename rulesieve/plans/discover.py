"""Discovery from end to end: sample, mine each round, unite, validate, recover constants, take a cover.

Variants are settings: another sampler or none, with or without the gate, with or without recovery, one round or
several, driver-side or superstep mining.
"""

from __future__ import annotations

import time
import uuid
from collections.abc import Sequence
from contextlib import contextmanager
from dataclasses import dataclass, field, replace

from pyspark import SparkContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Rule, fd
from ..operators import constants as C
from ..operators import gate as G
from ..operators import reasoning as R
from ..operators import sampling as S
from ..operators.evidence import TooManyAttributes, agreeing_pairs, evidence, split_attributes
from ..operators.lattice import Counters, Gate, Mined, bits_of, mine_by_groups, mine_local, mine_supersteps
from ..operators.support import confidences, threshold
from ..sources.catalog import TID, type_class


@dataclass(frozen=True)
class DiscoveryConfig:
    """All parameters; values without a published default are marked ours."""

    ratio: float = 0.1
    rounds: int | None = 2  # None: as planned
    sampler: str | None = "walk"  # walk, bfs, uniform, or None for all data
    length: int = 4  # of walks and of neighbourhoods
    stop: float = 0.2  # ours
    eps: float = 0.1
    slope: float = 0.2
    sigma: float = 1e-4  # of all pairs
    sigma_mode: str = "ratio_on_sample"  # or "theorem"
    delta: float = 0.9
    beta: float = 0.9
    alpha: float = 0.8
    max_len: int = 2
    min_const_freq: float = 0.2
    gate: bool = False
    prune_conf: float = 0.9  # ours
    sequences: int = G.SEQUENCES
    fine_sequences: int = 0  # labels drawn on all data; the published number is in gate.FINE_SEQUENCES
    gate_jobs: bool = False  # rewards counted by executors instead of on the driver
    epochs: int = 60  # ours; the published number is in gate.EPOCHS
    recover: bool = True
    validate: bool = True
    mode: str = "supersteps"  # or "local"
    parts: int | None = None  # tasks that work units are dealt to
    most_relevant: int | None = None  # attributes tried for a head, the most selective first; all
    conf_floor: float | None = None  # end a body whose last predicate cost that much confidence
    max_degree: int | None = None  # hashed neighbours that a group keeps; all
    seed: int = 42


@dataclass
class RunReport:
    """Seconds of each phase, work counters, and what was found at each stage."""

    seconds: dict[str, float] = field(default_factory=dict)
    jobs: dict[str, int] = field(default_factory=dict)
    work: Counters = field(default_factory=Counters)
    plan: S.RoundPlan | None = None
    sampled: int = 0
    mined: int = 0
    valid: int = 0
    gate_labels: int = 0
    meets_alpha: bool | None = None

    @contextmanager
    def phase(self, name: str):
        began = time.perf_counter()
        sc = SparkContext._active_spark_context
        group = f"{name}-{uuid.uuid4().hex}"
        if sc is not None:
            sc.setJobGroup(group, name)
        try:
            yield
        finally:
            if sc is not None:
                self.jobs[name] = self.jobs.get(name, 0) + len(sc.statusTracker().getJobIdsForGroup(group))
                sc._jsc.clearJobGroup()
        self.seconds[name] = self.seconds.get(name, 0.0) + time.perf_counter() - began

    def mining_seconds(self) -> float:
        """Without loading and index building, as published times are."""
        return sum(v for k, v in self.seconds.items() if k not in ("load", "index"))


@dataclass
class Found:
    rules: list[Rule]
    measured: dict[Rule, tuple[int, int]]
    patterns: list[Rule]
    cover: list[Rule]
    report: RunReport
    gate: G.GateModel | None = None


def predicate_space(df: DataFrame, attrs: Sequence[str], min_pairs: int = 1) -> list[str]:
    """Attributes of comparable types on which at least ``min_pairs`` ordered pairs agree; one pass for all."""
    kinds = dict(df.dtypes)
    usable = [a for a in attrs if type_class(kinds[a]) not in ("vector", "float")]
    items = df.select(F.explode(F.array(*[F.struct(F.lit(a).alias("a"), F.col(a).cast("string").alias("v")) for a in usable])).alias("x")).select("x.*").filter("v is not null")
    pairs = items.groupBy("a", "v").agg(F.count("*").alias("n")).groupBy("a").agg(F.sum((F.col("n").cast("decimal(19,0)") * (F.col("n") - 1)).cast("decimal(38,0)")).alias("p"))
    have = {r.a for r in pairs.filter(F.col("p") >= min_pairs).collect()}
    return [a for a in usable if a in have]


def relevant(space: Sequence[str], head: str, k: int | None = None, scores: dict[str, float] | None = None) -> list[str]:
    """Predicates worth trying for a head: all others, or the ``k`` best by a score."""
    own = [a for a in space if a != head]
    return own if k is None else sorted(own, key=lambda a: (-(scores or {}).get(a, 0.0), a))[:k]


def restrict(df: DataFrame, attrs: Sequence[str]) -> DataFrame:
    """Tuples that agree with another on at least one attribute of the space."""
    lists = S.position_lists(df, attrs)
    return df.join(lists.select(F.col("tid").alias(TID)).distinct(), TID, "left_semi")


def discover(df: DataFrame, relation: str, attrs: Sequence[str], heads: Sequence[str], cfg: DiscoveryConfig | None = None, gate: G.GateModel | None = None) -> Found:
    """Rules of one relation with equality bodies over ``attrs``, and its constant patterns."""
    cfg = cfg or DiscoveryConfig()
    rep = RunReport()
    attrs = list(attrs)
    with rep.phase("load"):
        df = df.select(TID, *attrs).persist()
        n = df.count()
    sigma_all = threshold(cfg.sigma, n, n)
    rep.plan = S.plan_rounds(cfg.ratio, cfg.beta, sigma_all, cfg.eps, cfg.slope, cfg.delta)
    rounds = cfg.rounds or rep.plan.k
    with rep.phase("index"):
        lists = S.position_lists(df, attrs, n).persist() if cfg.sampler in ("walk", "bfs") else None
        if lists is not None:
            lists.count()
        bounds = agreeing_pairs(df, attrs)  # no rule has more support than any of its predicates
    with rep.phase("sample"):
        rows = sample_rows(df, relation, attrs, cfg, rounds, lists).persist()
        sizes = {r["round"]: r["count"] for r in rows.groupBy("round").count().collect()}
        rep.sampled = sum(sizes.values())
    sigma, delta = thresholds(cfg, rep.plan, sizes, sigma_all)
    with rep.phase("evidence"):
        try:
            masks = evidence(rows, attrs, ["round"], split_attributes(rows, attrs, ["round"])).persist()
            masks.count()
        except TooManyAttributes:  # levels are then counted by groups
            masks = None
    head_bits = [attrs.index(h) for h in heads]
    known: dict[tuple[int, int, int], tuple[float, float]] = {}
    on_all: dict[tuple[int, int], tuple[float, float]] = {}
    if cfg.gate and gate is None and sizes and len(attrs) <= G.MOST_PREDICATES:
        with rep.phase("gate"):
            own = masks if masks is not None else rows.filter(F.col("round") == min(sizes))
            gate, seen, on_all = learn_gate(own, attrs, head_bits, sigma[min(sizes)], delta, cfg, full=df if cfg.fine_sequences else None, sigma_full=sigma_all)
            known = {(min(sizes), h, b): v for (b, h), v in seen.items()} if masks is not None else {}
            rep.gate_labels = gate.seen
    with rep.phase("mine"):
        if masks is not None:
            found = mine_rounds(masks, sorted(sizes), head_bits, len(attrs), sigma, delta, cfg, allowed_growths(attrs, heads, bounds, cfg, gate), rep.work, known)
            unite = {(tuple(attrs[i] for i in bits_of(m.body)), attrs[m.head]) for m in found}
        else:
            unite = set()
            for r in sorted(sizes):
                unite |= {(b, h) for b, h, _, _ in mine_by_groups(rows.filter(F.col("round") == r), heads, attrs, sigma[r], delta, cfg.max_len, rep.work)}
        rep.mined = len(unite)
    measured: dict[Rule, tuple[int, int]] = {}
    with rep.phase("validate"):
        hopeless = {x for x in unite if cfg.validate and min(bounds[a] for a in (*x[0], x[1])) < sigma_all}
        rep.work.pruned_by_bound += len(hopeless)
        for body, head, b, s in validate(df, sorted(unite - hopeless), known={(tuple(attrs[i] for i in bits_of(b)), attrs[h]): v for (b, h), v in on_all.items()}):
            if not cfg.validate or (s >= sigma_all and b and s >= cfg.delta * b):
                measured[fd(relation, body, head)] = (s, b)
        rules = R.minimal(measured)
        rep.valid = len(rules)
        rep.meets_alpha = rep.mined == 0 or rep.valid / rep.mined >= cfg.alpha
    patterns: list[Rule] = []
    if cfg.recover:
        with rep.phase("recover"):
            patterns = recover_patterns(df, rows, relation, attrs, heads, rules, cfg, n)
    with rep.phase("cover"):
        cover = R.cover(rules)
    for x in (df, rows, masks, lists):
        if x is not None:
            x.unpersist()
    return Found(sorted(rules, key=str), measured, patterns, cover, rep, gate)


def sample_rows(df: DataFrame, relation: str, attrs: Sequence[str], cfg: DiscoveryConfig, rounds: int, lists: DataFrame | None) -> DataFrame:
    """The tuples of all rounds with their ``round``."""
    if cfg.sampler is None:
        return df.withColumn("round", F.lit(0))
    if cfg.sampler == "uniform":
        out = None
        for r in range(rounds):
            one = S.uniform_sample(df, relation, cfg.ratio, cfg.seed + r).withColumn("round", F.lit(r))
            out = one if out is None else out.unionByName(one)
        return out
    if cfg.sampler == "walk":
        got = S.walk_sample(df, attrs, cfg.ratio, length=cfg.length, stop=cfg.stop, seed=cfg.seed, rounds=rounds, lists=lists)
    elif cfg.sampler == "bfs":
        got = S.bfs_sample(df, attrs, cfg.ratio, length=cfg.length, seed=cfg.seed, rounds=rounds, lists=lists, max_degree=cfg.max_degree)
    else:
        raise ValueError(cfg.sampler)
    return S.restore(df, got)


def thresholds(cfg: DiscoveryConfig, plan: S.RoundPlan, sizes: dict[int, int], sigma_all: int) -> tuple[dict[int, int], float]:
    """Support of each round and confidence on samples."""
    if cfg.sampler is None:
        return {r: sigma_all for r in sizes}, cfg.delta
    if cfg.sigma_mode == "theorem":
        return {r: plan.sigma for r in sizes}, plan.delta
    return {r: threshold(cfg.sigma, k, k) for r, k in sizes.items()}, plan.delta


def mine_rounds(masks: DataFrame, rounds: Sequence[int], heads: Sequence[int], m: int, sigma: dict[int, int], delta: float, cfg: DiscoveryConfig, allow: Gate | None, work: Counters, known: dict | None = None) -> list[Mined]:
    if cfg.mode == "supersteps":
        return mine_supersteps(masks, rounds, heads, range(m), sigma, delta, cfg.max_len, allow, work, cfg.parts, cfg.conf_floor, known)
    out = []
    for r in rounds:
        own = [(x["mask"], int(x.n)) for x in masks.filter(F.col("round") == r).collect()]
        out += mine_local(own, heads, range(m), sigma[r], delta, cfg.max_len, allow, r, work, cfg.conf_floor)
    return out


def allowed_growths(attrs: Sequence[str], heads: Sequence[str], bounds: dict[str, int], cfg: DiscoveryConfig, gate: G.GateModel | None) -> Gate | None:
    """What the gate and the choice of relevant attributes let pass."""
    learned = gate.as_gate() if gate is not None else None
    if cfg.most_relevant is None:
        return learned
    chosen = {attrs.index(h): {attrs.index(a) for a in relevant(attrs, h, cfg.most_relevant, {a: -float(bounds[a]) for a in attrs})} for h in heads}

    def allowed(head: int, body: int, later: Sequence[int]) -> Sequence[int]:
        own = [p for p in later if p in chosen[head]]
        return learned(head, body, own) if learned and own else own

    return allowed


Supports = dict[tuple[int, int], tuple[float, float]]


def learn_gate(own: DataFrame, attrs: Sequence[str], heads: Sequence[int], sigma: int, delta: float, cfg: DiscoveryConfig, full: DataFrame | None = None, sigma_full: int | None = None) -> tuple[G.GateModel, Supports, Supports]:
    """The gate, and the supports that its training counted on the first round and on all data.

    Pre-trained on the first round's evidence (or on its rows, where there is none), and fine-tuned with labels drawn on
    all data, ``full``, where that is given.
    """
    if "mask" not in own.columns:
        env = G.JobEnv.on_data(own, attrs, sigma, delta, cfg.max_len)
    else:
        first = own.agg(F.min("round")).first()[0]
        if cfg.gate_jobs:
            env = G.JobEnv.on_evidence(own, first, len(attrs), sigma, delta, cfg.max_len)
        else:
            env = G.RuleEnv.of([(x["mask"], int(x.n)) for x in own.filter(F.col("round") == first).collect()], len(attrs), sigma, delta, cfg.max_len)
    training = G.pretrain(env, heads, cfg.sequences, steps=cfg.max_len + 1, seed=cfg.seed)
    gate = G.fit_gate(training.labels, len(attrs), epochs=cfg.epochs, rate=1e-3, prune_conf=cfg.prune_conf)
    if full is None or not cfg.fine_sequences:
        return gate, env.memory, {}
    env2 = G.JobEnv.on_data(full, attrs, sigma_full or sigma, cfg.delta, cfg.max_len)
    gate = G.finetune(gate, env2, training.q, heads, cfg.fine_sequences, epochs=cfg.epochs)
    return gate, env.memory, env2.memory


def validate(df: DataFrame, rules: Sequence[tuple[tuple[str, ...], str]], batch: int = 64, known: dict | None = None) -> list[tuple[tuple[str, ...], str, int, int]]:
    """(body, head, body_supp, supp) on all data; rules that are not ``known`` are counted in batches of one job each."""
    known = known or {}
    out = [(b, h, *map(int, known[b, h])) for b, h in rules if (b, h) in known]
    rules = [x for x in rules if x not in known]
    for i in range(0, len(rules), batch):
        part = rules[i : i + batch]
        got = {(r.body, r["head"]): (int(r.body_supp), int(r.supp)) for r in confidences(df, [(list(b), h) for b, h in part]).collect()}
        out += [(b, h, *got[" & ".join(b), h]) for b, h in part]
    return out


def recover_patterns(df: DataFrame, sample: DataFrame, relation: str, attrs: Sequence[str], heads: Sequence[str], rules: Sequence[Rule], cfg: DiscoveryConfig, n: int) -> list[Rule]:
    """Minimal constant rules of templates that no variable rule makes redundant; a level of templates is one job.

    Support is tuples for one-variable rules and pairs for two.
    """
    templates = C.mine_templates(sample, relation, attrs, heads, max_fixed=1, max_equal=1)
    known = {(frozenset(p.la for p in r.body), r.head.la) for r in rules}
    templates = [t for t in templates if not any(h == t.head and b <= set(t.equal) | set(t.fixed) for b, h in known if not t.unary)]
    if not templates:
        return []
    least = cfg.min_const_freq * n
    found = C.resume(df, templates, attrs, threshold(cfg.sigma, n, n), cfg.delta, threshold(cfg.sigma, n), lambda t: least if t.unary else least * (least - 1), cfg.max_len, least)  # a value of n rows has n (n - 1) pairs at most
    out = {p.template.instance(p.values, p.head_value) for p in found if p.template.unary or not any(h == p.template.head and b <= set(p.template.equal) | set(p.template.fixed) for b, h in known)}
    return sorted(out, key=str)


def accuracy(truth: Found, found: Found) -> dict[str, float]:
    """Precision and recall against what all data gives; patterns count with the rules."""
    true, got = [*truth.rules, *truth.patterns], [*found.rules, *found.patterns]
    return {"precision": R.precision(got, true), "recall": R.recall(true, got), "recall_covered": R.recall(truth.rules, found.rules, "covered")}


VARIANTS = {
    "ours": {"gate": True},
    "random_sampling": {"gate": True, "sampler": "uniform"},
    "full_data": {"gate": True, "sampler": None, "rounds": 1},
    "no_gate": {"gate": False},
    "no_recovery": {"gate": True, "recover": False},
    "bfs": {"gate": True, "sampler": "bfs"},
    "bfs_capped": {"gate": True, "sampler": "bfs", "length": 2, "max_degree": 16},
    "single_round": {"gate": True, "rounds": 1},
    "sequential": {"gate": True, "mode": "local"},
    "fine_tuned": {"gate": True, "fine_sequences": 50},
    "parallel_gate": {"gate": True, "gate_jobs": True},
    "dealt_units": {"gate": True, "parts": 4},
}


def variant(name: str, cfg: DiscoveryConfig | None = None) -> DiscoveryConfig:
    return replace(cfg or DiscoveryConfig(), **VARIANTS[name])
