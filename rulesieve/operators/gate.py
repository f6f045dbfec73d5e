"""A learned gate on predicate growth: which predicate to add to a body on the way to a head.

Labels come from deep Q-learning: states are body bits, an action adds a predicate that is not in the body, the reward
is the gain in confidence (a fixed loss if the support threshold is missed or the body is too long). Following the
trained network labels (body, predicate, head) triples by whether the head's thresholds are reached, and a feed-forward
classifier learned from the labels becomes the gate. Rewards come from evidence on the driver, or from jobs over distributed
evidence or all data (``JobEnv``), all sequences of a step at once.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from .lattice import Gate, bits_of, evaluate_level
from .support import set_squares

HIDDEN, SEQUENCES, FINE_SEQUENCES = 200, 500, 50
EPOCHS, BATCH, RATE = 300, 64, 1e-4
DISCOUNT, STEPS, LOSS = 0.9, 5, -1.0
MOST_PREDICATES = 62  # states are bits of a long


class Net:
    """Feed-forward network with two hidden layers and Adam; plain arrays, so it can be broadcast."""

    def __init__(self, n_in: int, n_out: int, hidden: int = HIDDEN, seed: int = 42) -> None:
        rng = np.random.default_rng(seed)
        sizes = [n_in, hidden, hidden, n_out]
        self.w = [rng.normal(0, np.sqrt(2 / a), (a, b)) for a, b in zip(sizes, sizes[1:])]
        self.b = [np.zeros(b) for b in sizes[1:]]
        self.m = [np.zeros_like(x) for x in [*self.w, *self.b]]
        self.v = [np.zeros_like(x) for x in [*self.w, *self.b]]
        self.t = 0

    def clone(self) -> Net:
        import copy

        return copy.deepcopy(self)

    def forward(self, x: np.ndarray) -> list[np.ndarray]:
        acts = [x]
        for i, (w, b) in enumerate(zip(self.w, self.b)):
            x = x @ w + b
            acts.append(np.maximum(x, 0) if i < len(self.w) - 1 else x)
            x = acts[-1]
        return acts

    def __call__(self, x: np.ndarray) -> np.ndarray:
        return self.forward(np.atleast_2d(x))[-1]

    def step(self, x: np.ndarray, grad_out: Callable[[np.ndarray], np.ndarray], rate: float = RATE) -> None:
        """One Adam step; ``grad_out`` gives the loss's gradient at the outputs."""
        acts = self.forward(x)
        g = grad_out(acts[-1]) / len(x)
        gw, gb = [], []
        for i in range(len(self.w) - 1, -1, -1):
            gw.insert(0, acts[i].T @ g)
            gb.insert(0, g.sum(0))
            if i:
                g = (g @ self.w[i].T) * (acts[i] > 0)
        self.t += 1
        for k, (par, grad) in enumerate(zip([*self.w, *self.b], [*gw, *gb])):
            self.m[k] = 0.9 * self.m[k] + 0.1 * grad
            self.v[k] = 0.999 * self.v[k] + 0.001 * grad * grad
            par -= rate * (self.m[k] / (1 - 0.9**self.t)) / (np.sqrt(self.v[k] / (1 - 0.999**self.t)) + 1e-8)


@dataclass
class RuleEnv:
    """Rewards from evidence; supports that were asked for once are remembered and can feed mining."""

    masks: np.ndarray
    counts: np.ndarray
    m: int
    sigma: float
    delta: float
    max_len: int = 5
    memory: dict[tuple[int, int], tuple[float, float]] = field(default_factory=dict)
    asked: int = 0

    @classmethod
    def of(cls, evidence: Sequence[tuple[int, int]], m: int, sigma: float, delta: float, max_len: int = 5) -> RuleEnv:
        return cls(np.array([e for e, _ in evidence], np.int64), np.array([float(n) for _, n in evidence]), m, sigma, delta, max_len)

    def measure(self, bodies: Sequence[int], heads: Sequence[int]) -> list[tuple[float, float]]:
        """(body support, support) of each (body, head) in one batch."""
        fresh = sorted({(b, h) for b, h in zip(bodies, heads)} - set(self.memory))
        self.asked += len(fresh)
        if fresh:
            self.memory |= self._ask(fresh)
        return [self.memory[b, h] for b, h in zip(bodies, heads)]

    def _ask(self, fresh: list[tuple[int, int]]) -> dict[tuple[int, int], tuple[float, float]]:
        out = {}
        for b, h in fresh:
            hit = (self.masks & b) == b
            out[b, h] = (float(self.counts[hit].sum()), float(self.counts[hit & ((self.masks >> h & 1) == 1)].sum()))
        return out

    def conf(self, body: int, head: int) -> float:
        n, s = self.memory[body, head]
        return s / n if n else 0.0

    def step_batch(self, states: Sequence[int], actions: Sequence[int], heads: Sequence[int]) -> tuple[list[int], np.ndarray]:
        """Next states and rewards of many sequences."""
        nxt = [s | 1 << a for s, a in zip(states, actions)]
        got = self.measure([*states, *nxt], [*heads, *heads])[len(states) :]
        out = []
        for s, t, h, (_, supp) in zip(states, nxt, heads, got):
            bad = supp < self.sigma or t.bit_count() > self.max_len
            out.append(LOSS if bad else self.conf(t, h) - self.conf(s, h))
        return nxt, np.array(out)

    def reached(self, body: int, head: int) -> bool:
        n, s = self.measure([body], [head])[0]
        return s >= self.sigma and n > 0 and s >= self.delta * n


@dataclass
class JobEnv(RuleEnv):
    """Rewards that executors count: what one step of all sequences asks for is one job, and only counts come back."""

    count: Callable[[list[tuple[int, int]]], dict[tuple[int, int], tuple[float, float]]] | None = None
    jobs: int = 0

    def _ask(self, fresh: list[tuple[int, int]]) -> dict[tuple[int, int], tuple[float, float]]:
        self.jobs += 1
        got = self.count(fresh)
        return {x: got.get(x, (0.0, 0.0)) for x in fresh}

    @classmethod
    def on_evidence(cls, evidence: DataFrame, rnd: int, m: int, sigma: float, delta: float, max_len: int = 5) -> JobEnv:
        """Counts over distributed evidence (round, mask, n)."""

        def count(fresh):
            got = evaluate_level(evidence, [(rnd, h, b) for b, h in fresh], evidence.sparkSession)
            return {(b, h): (float(n), float(s)) for (_, h, b), (n, s) in got.items()}

        return cls(np.zeros(0, np.int64), np.zeros(0), m, sigma, delta, max_len, count=count)

    @classmethod
    def on_data(cls, df: DataFrame, attrs: Sequence[str], sigma: float, delta: float, max_len: int = 5) -> JobEnv:
        """Counts over all tuples of a relation, by groups: no evidence is made."""

        def count(fresh):
            sets = sorted({x for b, h in fresh for x in (frozenset(attrs[i] for i in bits_of(b)), frozenset(attrs[i] for i in bits_of(b | 1 << h)))}, key=sorted)
            got = {sets[r["set"]]: float(r.supp) for r in set_squares(df, sets).collect()}
            names = lambda mask: frozenset(attrs[i] for i in bits_of(mask))
            return {(b, h): (got.get(names(b), 0.0), got.get(names(b | 1 << h), 0.0)) for b, h in fresh}

        return cls(np.zeros(0, np.int64), np.zeros(0), len(attrs), sigma, delta, max_len, count=count)


def bits(states: Sequence[int], m: int) -> np.ndarray:
    return ((np.array(states, np.int64)[:, None] >> np.arange(m)) & 1).astype(float)


def _inputs(states: Sequence[int], heads: Sequence[int], m: int) -> np.ndarray:
    return np.hstack([bits(states, m), np.eye(m)[np.array(heads, int)]])


@dataclass
class Training:
    """What training leaves: the Q network, labels (body, predicate, head, label) and the losses of each step."""

    q: Net
    labels: list[tuple[int, int, int, int]]
    losses: list[float]


def pretrain(env: RuleEnv, heads: Sequence[int], sequences: int = SEQUENCES, steps: int = STEPS, explore: float = 0.3, seed: int = 42, rate: float = 1e-3, batch: int = 32, hidden: int = HIDDEN) -> Training:
    """Train the Q network on ``sequences`` sequences, then label by following it."""
    rng = np.random.default_rng(seed)
    q = Net(2 * env.m, env.m, hidden, seed)
    target = q.clone()
    losses = []
    for first in range(0, sequences, batch):
        n = min(batch, sequences - first)
        hs = rng.choice(list(heads), n).tolist()
        states = [0] * n
        for step in range(steps):
            allowed = ~bits(states, env.m).astype(bool) & ~np.eye(env.m, dtype=bool)[hs]
            if not allowed.any(1).all():
                break
            values = np.where(allowed, q(_inputs(states, hs, env.m)), -np.inf)
            free = np.array([rng.choice(np.flatnonzero(a)) for a in allowed])
            acts = np.where(rng.random(n) < (1.0 if step == 0 else explore), free, values.argmax(1))
            nxt, reward = env.step_batch(states, acts.tolist(), hs)
            later = ~bits(nxt, env.m).astype(bool) & ~np.eye(env.m, dtype=bool)[hs]
            future = np.where(later, target(_inputs(nxt, hs, env.m)), -np.inf).max(1)
            goal = reward + DISCOUNT * np.where(np.isfinite(future) & (reward > LOSS), future, 0.0)
            x = _inputs(states, hs, env.m)

            def grad(out: np.ndarray) -> np.ndarray:
                g = np.zeros_like(out)
                diff = out[np.arange(n), acts] - goal
                losses.append(float((diff**2).mean()))
                g[np.arange(n), acts] = 2 * diff
                return g

            target = q.clone()
            q.step(x, grad, rate)
            states = nxt
    return Training(q, label_sequences(env, q, heads, sequences, steps, seed + 1), losses)


def label_sequences(env: RuleEnv, q: Net, heads: Sequence[int], sequences: int, steps: int = STEPS, seed: int = 1) -> list[tuple[int, int, int, int]]:
    """Follow the best values from a random first predicate; a growth is labelled 1 if its body reaches the thresholds
    or an extension of it along the sequence does, and 0 if its support is lost or nothing on the way reaches them."""
    rng = np.random.default_rng(seed)
    hs = rng.choice(list(heads), sequences).tolist()
    states, paths = [0] * sequences, [[] for _ in range(sequences)]
    live = list(range(sequences))
    for step in range(steps):
        going = []
        values = q(_inputs([states[i] for i in live], [hs[i] for i in live], env.m)) if live else []
        for i, v in zip(live, values):
            open_ = [p for p in range(env.m) if not states[i] >> p & 1 and p != hs[i]]
            if open_:
                act = int(rng.choice(open_)) if step == 0 else max(open_, key=lambda p, v=v: v[p])
                paths[i].append((states[i], act))
                states[i] |= 1 << act
                going.append(i)
        got = env.measure([states[i] for i in going], [hs[i] for i in going])  # all sequences of a step at once
        live = [i for i, (_, supp) in zip(going, got) if supp >= env.sigma and not env.reached(states[i], hs[i])]
    out: dict[tuple[int, int, int], int] = {}
    for state, h, path in zip(states, hs, paths):
        good = int(env.reached(state, h))
        for s, a in path:
            out[s, a, h] = max(out.get((s, a, h), 0), good)
    return [(s, a, h, y) for (s, a, h), y in sorted(out.items())]


@dataclass
class GateModel:
    """The classifier over (body bits, predicate, head); rejects only where it is sure enough."""

    net: Net
    m: int
    prune_conf: float = 0.9
    seen: int = 0

    def p_false(self, bodies: Sequence[int], preds: Sequence[int], heads: Sequence[int]) -> np.ndarray:
        x = np.hstack([_inputs(bodies, heads, self.m), np.eye(self.m)[np.array(preds, int)]])
        return 1 / (1 + np.exp(np.clip(self.net(x)[:, 0], -30, 30)))

    def accept(self, bodies: Sequence[int], preds: Sequence[int], heads: Sequence[int]) -> np.ndarray:
        return self.p_false(bodies, preds, heads) < self.prune_conf

    def as_gate(self) -> Gate:
        def allowed(head: int, body: int, later: Sequence[int]) -> Sequence[int]:
            later = list(later)
            ok = self.accept([body] * len(later), later, [head] * len(later))
            return [p for p, a in zip(later, ok) if a]

        return allowed


def fit_gate(labels: list[tuple[int, int, int, int]], m: int, epochs: int = EPOCHS, rate: float = RATE, batch: int = BATCH, hidden: int = HIDDEN, prune_conf: float = 0.9, seed: int = 42, start: GateModel | None = None) -> GateModel:
    """Train the classifier on labels; ``start`` continues an earlier one (fine-tuning)."""
    rng = np.random.default_rng(seed)
    net = start.net.clone() if start else Net(3 * m, 1, hidden, seed)
    if labels:
        s, a, h, y = (list(c) for c in zip(*labels))
        x = np.hstack([_inputs(s, h, m), np.eye(m)[np.array(a)]])
        y = np.array(y, float)
        weight = np.where(y == 1, 0.5 / max(y.mean(), 1e-9), 0.5 / max(1 - y.mean(), 1e-9)) if 0 < y.mean() < 1 else np.ones(len(y))
        for _ in range(epochs):
            order = rng.permutation(len(y))
            for i in range(0, len(order), batch):
                part = order[i : i + batch]
                net.step(x[part], lambda z, p=part: ((1 / (1 + np.exp(-np.clip(z[:, 0], -30, 30))) - y[p]) * weight[p])[:, None], rate)
    return GateModel(net, m, prune_conf, len(labels) + (start.seen if start else 0))


def finetune(gate: GateModel, env: RuleEnv, q: Net, heads: Sequence[int], sequences: int = FINE_SEQUENCES, seed: int = 7, epochs: int = EPOCHS) -> GateModel:
    """Fresh labels from another environment (all data instead of a sample), learned on top."""
    return fit_gate(label_sequences(env, q, heads, sequences, seed=seed), gate.m, epochs=epochs, prune_conf=gate.prune_conf, start=gate)


def filter_candidates(candidates: DataFrame, gate: GateModel) -> DataFrame:
    """Candidate growths (body, pred, head) that the gate lets pass, scored where they are by a broadcast network."""
    shared = candidates.sparkSession.sparkContext.broadcast(gate)

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in parts:
            if len(pdf):
                ok = shared.value.accept(pdf["body"].tolist(), pdf["pred"].tolist(), pdf["head"].tolist())
                yield pdf[ok]

    return candidates.mapInPandas(run, candidates.schema)
