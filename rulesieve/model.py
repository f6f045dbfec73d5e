"""Predicates, rules, patterns and tableaux, all plain driver-side values.

A rule reads ``rel(t) & rel2(s) & t.a = s.b & t.c = 'x' -> t.d = s.d``. Predicates compare attributes of two tuple
variables, fix a constant, ask for any value (``= _``) or call a Boolean pair model (``model@0.9(t.a, s.b)``).
"""

from __future__ import annotations

import re
from collections import defaultdict
from collections.abc import Iterable
from dataclasses import dataclass, field
from itertools import permutations, product

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True, order=True)
class ConstCmp:
    """``var.attr = value`` or ``<>``."""

    var: str
    attr: str
    value: object
    op: str = "="

    @property
    def vars(self) -> tuple[str, ...]:
        return (self.var,)

    def to_column(self, col) -> Column:
        c = col(self.var, self.attr) == F.lit(self.value)
        return c if self.op == "=" else ~c

    def renamed(self, m: dict[str, str]) -> ConstCmp:
        return ConstCmp(m.get(self.var, self.var), self.attr, self.value, self.op)

    def __str__(self) -> str:
        v = "'" + self.value.replace("'", "''") + "'" if isinstance(self.value, str) else str(self.value)
        return f"{self.var}.{self.attr} {self.op} {v}"


@dataclass(frozen=True, order=True)
class WildcardCmp:
    """``var.attr = _``: the value exists."""

    var: str
    attr: str

    @property
    def vars(self) -> tuple[str, ...]:
        return (self.var,)

    def to_column(self, col) -> Column:
        return col(self.var, self.attr).isNotNull()

    def renamed(self, m: dict[str, str]) -> WildcardCmp:
        return WildcardCmp(m.get(self.var, self.var), self.attr)

    def __str__(self) -> str:
        return f"{self.var}.{self.attr} = _"


@dataclass(frozen=True, order=True)
class AttrCmp:
    """``left.la = right.ra`` or ``<>``, written with the smaller side first."""

    left: str
    la: str
    right: str
    ra: str
    op: str = "="

    def __post_init__(self) -> None:
        if (self.right, self.ra) < (self.left, self.la):
            a = (self.left, self.la)
            object.__setattr__(self, "left", self.right)
            object.__setattr__(self, "la", self.ra)
            object.__setattr__(self, "right", a[0])
            object.__setattr__(self, "ra", a[1])

    @property
    def vars(self) -> tuple[str, ...]:
        return (self.left, self.right)

    def to_column(self, col) -> Column:
        c = col(self.left, self.la) == col(self.right, self.ra)
        return c if self.op == "=" else ~c

    def renamed(self, m: dict[str, str]) -> AttrCmp:
        return AttrCmp(m.get(self.left, self.left), self.la, m.get(self.right, self.right), self.ra, self.op)

    def __str__(self) -> str:
        return f"{self.left}.{self.la} {self.op} {self.right}.{self.ra}"


@dataclass(frozen=True, order=True)
class ModelCmp:
    """``model(left.la, right.ra)``: a Boolean pair model holds."""

    model: str
    left: str
    la: str
    right: str
    ra: str

    @property
    def vars(self) -> tuple[str, ...]:
        return (self.left, self.right)

    def renamed(self, m: dict[str, str]) -> ModelCmp:
        return ModelCmp(self.model, m.get(self.left, self.left), self.la, m.get(self.right, self.right), self.ra)

    def __str__(self) -> str:
        return f"{self.model}({self.left}.{self.la}, {self.right}.{self.ra})"


Predicate = ConstCmp | WildcardCmp | AttrCmp | ModelCmp


@dataclass(frozen=True)
class Rule:
    """Relation atoms, a body and a head."""

    atoms: tuple[tuple[str, str], ...]  # (variable, relation)
    body: frozenset
    head: Predicate

    @property
    def relation(self) -> dict[str, str]:
        return dict(self.atoms)

    @property
    def head_vars(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys(self.head.vars))

    def check(self) -> Rule:
        """Every variable is bound by one atom, and the head is not part of the body."""
        names = [v for v, _ in self.atoms]
        if len(set(names)) != len(names):
            raise ValueError("a variable is bound twice")
        for p in [*self.body, self.head]:
            if missing := [v for v in p.vars if v not in names]:
                raise ValueError(f"unbound variable {missing[0]} in {p}")
        return self

    @property
    def trivial(self) -> bool:
        return self.head in self.body

    def __str__(self) -> str:
        parts = [f"{r}({v})" for v, r in self.atoms] + sorted(map(str, self.body))
        return " & ".join(parts) + " -> " + str(self.head)


_ATOM = re.compile(r"^(\w+)\((\w+)\)$")
_MODEL = re.compile(r"^([\w@.]+)\(\s*(\w+)\.(\w+)\s*,\s*(\w+)\.(\w+)\s*\)$")
_CMP = re.compile(r"^(\w+)\.(\w+)\s*(=|<>|!=)\s*(.+)$", re.S)


def parse_predicate(text: str) -> Predicate:
    text = text.strip()
    if m := _MODEL.match(text):
        return ModelCmp(*m.groups())
    m = _CMP.match(text)
    if not m:
        raise ValueError(f"not a predicate: {text}")
    var, attr, op, rest = m[1], m[2], "=" if m[3] == "=" else "<>", m[4].strip()
    if rest == "_":
        return WildcardCmp(var, attr)
    if rest[0] == "'":
        return ConstCmp(var, attr, rest[1:-1].replace("''", "'"), op)
    if n := re.match(r"^([A-Za-z_]\w*)\.(\w+)$", rest):
        return AttrCmp(var, attr, n[1], n[2], op)
    return ConstCmp(var, attr, float(rest) if re.search(r"[.eE]", rest) else int(rest), op)


def _split(text: str) -> list[str]:
    return [x for x in re.split(r"\s*&\s*(?=(?:[^']*'[^']*')*[^']*$)", text.strip()) if x]


def parse_rule(text: str) -> Rule:
    left, right = re.split(r"\s*->\s*(?=(?:[^']*'[^']*')*[^']*$)", text, maxsplit=1)
    atoms, body = [], set()
    for part in _split(left):
        if m := _ATOM.match(part):
            atoms.append((m[2], m[1]))
        else:
            body.add(parse_predicate(part))
    return Rule(tuple(atoms), frozenset(body), parse_predicate(right)).check()


def canonical(rule: Rule) -> Rule:
    """The smallest of the rule's forms under renaming variables of one relation."""
    by_rel: dict[str, list[str]] = defaultdict(list)
    for v, r in rule.atoms:
        by_rel[r].append(v)
    best = None
    names = {r: [f"{r}_{i}" for i in range(len(vs))] for r, vs in by_rel.items()}
    for choice in product(*(permutations(names[r]) for r in sorted(by_rel))):
        m = {v: n for r, ns in zip(sorted(by_rel), choice) for v, n in zip(by_rel[r], ns)}
        atoms = tuple(sorted((m[v], r) for v, r in rule.atoms))
        cand = Rule(atoms, frozenset(p.renamed(m) for p in rule.body), rule.head.renamed(m))
        if best is None or str(cand) < str(best):
            best = cand
    return best


def precedes(a: Rule, b: Rule) -> bool:
    """Same head and atoms, and a strictly smaller body."""
    return a.head == b.head and a.body < b.body


def pair(rel: str, other: str | None = None) -> tuple[tuple[str, str], ...]:
    return (("t", rel), ("s", other or rel))


def same(attr: str, op: str = "=") -> AttrCmp:
    return AttrCmp("t", attr, "s", attr, op)


def fd(rel: str, left: Iterable[str], right: str) -> Rule:
    """Functional dependency."""
    return Rule(pair(rel), frozenset(same(a) for a in left), same(right))


def cfd(rel: str, left: Iterable[str], right: str, constants: dict[str, object]) -> Rule:
    """Conditional functional dependency: constants hold on both tuples; the head may be a constant too."""
    body = {same(a) for a in left} | {ConstCmp(v, a, c) for a, c in constants.items() if a != right for v in "ts"}
    return Rule(pair(rel), frozenset(body), ConstCmp("t", right, constants[right]) if right in constants else same(right))


def md(left_rel: str, right_rel: str, models: Iterable[tuple[str, str, str]], head: tuple[str, str]) -> Rule:
    """Matching dependency: similar attribute pairs identify another pair."""
    return Rule(pair(left_rel, right_rel), frozenset(ModelCmp(m, "t", a, "s", b) for m, a, b in models), AttrCmp("t", head[0], "s", head[1]))


def dc(rel: str, predicates: Iterable[Predicate]) -> Rule:
    """A denial constraint as a rule: all but the last predicate imply the last one's negation."""
    *body, last = list(predicates)
    flip = "<>" if last.op == "=" else "="
    head = AttrCmp(last.left, last.la, last.right, last.ra, flip) if isinstance(last, AttrCmp) else ConstCmp(last.var, last.attr, last.value, flip)
    return Rule(pair(rel), frozenset(body), head)


# --------------------------------------------------------------------------------------
# Patterns: constants pulled out of the rule


@dataclass(frozen=True)
class Pattern:
    """A rule's shape and, apart from it, the constants (None: any value)."""

    shape: Rule
    constants: tuple[object, ...] = ()


def to_pattern(rule: Rule) -> Pattern:
    """Constants become wildcards of the shape, in the order of their text; negated ones keep their sign in the value."""
    fixed = sorted((p for p in [*rule.body, rule.head] if isinstance(p, ConstCmp)), key=lambda p: (p.var, p.attr, p.op, str(p.value)))
    swap = {p: WildcardCmp(p.var, p.attr) for p in fixed}
    shape = Rule(rule.atoms, frozenset(swap.get(p, p) for p in rule.body), swap.get(rule.head, rule.head))
    return Pattern(shape, tuple((p.var, p.attr, p.op, p.value) for p in fixed))


def from_pattern(pattern: Pattern) -> Rule:
    back: dict[WildcardCmp, list] = defaultdict(list)
    for var, attr, op, value in pattern.constants:
        if value is not None:
            back[WildcardCmp(var, attr)].append(ConstCmp(var, attr, value, op))
    body = {q for p in pattern.shape.body for q in (back.get(p) or [p])}
    head = pattern.shape.head
    if isinstance(head, WildcardCmp) and back.get(head):
        own = [q for q in back[head] if head not in pattern.shape.body or q not in body]
        head = own[0] if own else back[head][0]
    return Rule(pattern.shape.atoms, frozenset(body), head)


def pattern_class(rule: Rule) -> str:
    """``constant`` if the rule fixes any constant, else ``variable``."""
    return "constant" if any(isinstance(p, ConstCmp) for p in [*rule.body, rule.head]) else "variable"


@dataclass
class Tableau:
    """Rules that differ in constants only: their shape and one row of constants each."""

    shape: Rule
    rows: list[tuple] = field(default_factory=list)


def build_tableaux(rules: Iterable[Rule]) -> list[Tableau]:
    out: dict[Rule, Tableau] = {}
    for r in rules:
        p = to_pattern(r)
        out.setdefault(p.shape, Tableau(p.shape)).rows.append(p.constants)
    for t in out.values():
        t.rows.sort(key=str)
    return sorted(out.values(), key=lambda t: str(t.shape))


def expand_tableau(tableau: Tableau) -> list[Rule]:
    return [from_pattern(Pattern(tableau.shape, c)) for c in tableau.rows]
