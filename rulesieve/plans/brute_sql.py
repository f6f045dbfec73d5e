"""SQL that counts collective rules by brute force: the registered queries are held against it."""

from __future__ import annotations

from collections.abc import Sequence
from itertools import combinations

from ..model import ConstCmp, ModelCmp, Predicate, canonical
from . import collective as K

#: The token Jaccard of all pairs of documents that share a word, by counting shared words.
MATCHES = (
    "tok AS (SELECT DISTINCT doc_id, unnest(string_split(lower(text), ' ')) AS w FROM documents), size AS (SELECT doc_id, count(*) AS k FROM tok GROUP BY doc_id), "
    "both_ AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM tok a JOIN tok b ON a.w = b.w AND a.doc_id <> b.doc_id GROUP BY ALL), "
    "scored AS (SELECT x, y, c / (p.k + q.k - c) AS score FROM both_ JOIN size p ON p.doc_id = x JOIN size q ON q.doc_id = y)"
)


def bodies(atoms: K.Atoms, head: Predicate, preds: Sequence[Predicate], max_len: int) -> dict[str, frozenset]:
    """One body for each rule (by its canonical text) of up to ``max_len`` predicates that are linked to the head."""
    out: dict[str, frozenset] = {}
    for k in range(1, max_len + 1):
        for some in combinations(preds, k):
            if any(K.against(p, q) for p, q in combinations([*some, head], 2)):
                continue
            reached, rest = set(head.vars), set(some)
            while near := {p for p in rest if reached & set(p.vars)}:
                reached |= {v for p in near for v in p.vars}
                rest -= near
            if not rest:
                out.setdefault(str(canonical(K.rule_of(atoms, some, head))), frozenset(some))
    return out


def _sql(p: Predicate, names: dict[str, str]) -> str:
    at = lambda v, a: f"{names.get(v, v)}.{a}"
    if isinstance(p, ConstCmp):
        return f"{at(p.var, p.attr)} {p.op} " + (f"'{p.value}'" if isinstance(p.value, str) else str(p.value))
    if isinstance(p, ModelCmp):
        return f"EXISTS (SELECT 1 FROM matches m WHERE m.x = {at(p.left, 'tid')} AND m.y = {at(p.right, 'tid')})"
    return f"{at(p.left, p.la)} {p.op} {at(p.right, p.ra)}"


def _quote(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


def measure_sql(rel: dict[str, str], sigs: dict[str, str], body: frozenset, head: Predicate) -> str:
    """SQL of one row (supp, body_supp): distinct pairs of different head tuples over all valuations of ``sigs`` (relation
    -> table of used values with their number ``n``)."""
    t, s = dict.fromkeys(head.vars)
    others = sorted({v for p in body for v in p.vars} - {t, s})

    def where(names: dict[str, str]) -> str:
        plain = [_sql(p, names) for p in body if not set(p.vars) & set(others)]
        inner = [_sql(p, names) for p in body if set(p.vars) & set(others)]
        if others:
            plain.append(f"EXISTS (SELECT 1 FROM {', '.join(f'{sigs[rel[v]]} {v}' for v in others)} WHERE {' AND '.join(inner)})")
        return " AND ".join(plain)

    def sums(number: str, holds: str) -> str:
        return f"coalesce(sum({number}) FILTER ({holds}), 0) AS supp, coalesce(sum({number}), 0) AS body_supp"

    one = f"SELECT {sums(f'{t}.n * {s}.n', _sql(head, {}))} FROM {sigs[rel[t]]} {t}, {sigs[rel[s]]} {s} WHERE {where({})}"
    if rel[t] == rel[s]:
        own = f"SELECT {sums(f'{t}.n', _sql(head, {s: t}))} FROM {sigs[rel[t]]} {t} WHERE {where({s: t})}"
        one = f"SELECT p.supp - o.supp AS supp, p.body_supp - o.body_supp AS body_supp FROM ({one}) p, ({own}) o"
    return one


def mined_sql(ctes: str, sigs: dict[str, str], atoms: K.Atoms, head: Predicate, preds: Sequence[Predicate], max_len: int, ratio: float, delta: float) -> str:
    """SQL of the minimal rules of up to ``max_len`` predicates: every body is counted, and no valid one has a valid part."""
    rel = dict(atoms)
    t, s = dict.fromkeys(head.vars)
    parts = []
    for text, body in bodies(atoms, head, preds, max_len).items():
        smaller = [str(canonical(K.rule_of(atoms, x, head))) for k in range(1, len(body)) for x in combinations(body, k)]
        parts.append(f"SELECT {_quote(text)} AS rule, [{', '.join(map(_quote, smaller))}]::VARCHAR[] AS smaller, supp, body_supp FROM ({measure_sql(rel, sigs, body, head)})")
    size = f"(SELECT greatest(1, ceil({ratio} * (SELECT sum(n) FROM {sigs[rel[t]]}) * (SELECT sum(n) FROM {sigs[rel[s]]}))))"
    return f"WITH {ctes}, c AS ({' UNION ALL '.join(parts)}), v AS (SELECT * FROM c WHERE supp >= {size} AND supp >= {delta} * body_supp) SELECT rule, supp::BIGINT AS supp, body_supp::BIGINT AS body_supp FROM v WHERE NOT EXISTS (SELECT 1 FROM v x WHERE list_contains(v.smaller, x.rule))"
