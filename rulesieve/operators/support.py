"""Support and confidence: how many pairs of tuples satisfy a body, and a body with its head.

Support counts the distinct valuations of the head's variables. Counting is rewritten before Spark sees it: a
counted self join on equalities is a sum over group counts, inequalities are complements, and rules of three and more
variables run as a join tree that carries, for each head variable, classes of tuples that reach the same keys of
joins to come, with their number. Model predicates read the pair store, alone or as one more relation of the tree; a store of
values is always one more relation, so equal values are counted and not listed.

``mode`` says what a pair is: ``ordered`` (head variables of one relation take different tuples), ``all`` (any
valuation) or ``unordered`` (half of ordered). Counts are decimals: pairs of 10^12 rows exceed a long.

Attributes may have any names: inside they go by their positions.
"""

from __future__ import annotations

import math
from collections import defaultdict
from collections.abc import Iterable, Sequence
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import AttrCmp, ConstCmp, ModelCmp, Predicate, Rule, WildcardCmp
from ..sources.catalog import TID, Catalog

BIG = "decimal(38,0)"
#: Before an attribute's name: the md5 of its value, by which value stores name values.
KEY = "__key_"
MOST_INEQUALITIES = 3
#: Attribute sets that one scan counts (each makes a copy of the rows before they are summed up).
SETS_A_SCAN = 64
#: Attributes of those sets: grouping sets take 64 columns, and the sets are told by the bits of a long.
ATTRIBUTES_A_SCAN = 56


def big(c: str | Column) -> Column:
    return (F.col(c) if isinstance(c, str) else c).cast("decimal(19,0)")


def squares(count: str = "n") -> Column:
    """Sum over groups of the ordered pairs of different members."""
    return F.coalesce(F.sum((big(count) * (big(count) - 1)).cast(BIG)), F.lit(0)).cast(BIG)


def group_square(df: DataFrame, attrs: list[str]) -> DataFrame:
    """One row ``supp``: ordered pairs that agree on ``attrs`` (nulls agree with nothing)."""
    rows = df.dropna(subset=attrs) if attrs else df
    return rows.groupBy(*attrs).agg(F.count("*").alias("__n")).agg(squares("__n").alias("supp"))


def group_confidence(df: DataFrame, body: list[str], head: str) -> DataFrame:
    """One row (body_supp, supp) of ``body -> head`` with one shuffle by the body: fine groups are regrouped."""
    keys = [f"__a{i}" for i in range(len(body))]
    rows = df.dropna(subset=body).select(*[F.col(a).alias(k) for a, k in zip(body, keys)], F.col(head).alias("__h"))
    fine = rows.groupBy(*keys, "__h").agg(F.count("*").alias("__n"))
    pairs = F.when(F.col("__h").isNotNull(), big("__n") * (big("__n") - 1)).otherwise(0)
    by_body = fine.groupBy(*keys).agg(F.sum("__n").alias("__n"), F.sum(pairs.cast(BIG)).alias("__both"))
    return by_body.agg(squares("__n").alias("body_supp"), F.coalesce(F.sum("__both"), F.lit(0)).cast(BIG).alias("supp"))


def set_squares(df: DataFrame, sets: Sequence[frozenset[str]], by: Sequence[str] = ()) -> DataFrame:
    """(by..., set int, supp): ordered pairs that agree on each attribute set (given by its number), by one scan a batch.

    Rows are grouped by all sets of a batch at once (grouping sets), so they are read and shuffled once for all of them.
    Sets without a pair have no row.
    """
    keys = [f"__b{i}" for i in range(len(by))]
    batches: list[list[int]] = []
    held: set[str] = set()
    for i, one in enumerate(sets):
        if not batches or len(batches[-1]) >= SETS_A_SCAN or len(held | one) > ATTRIBUTES_A_SCAN:
            batches.append([])
            held = set()
        batches[-1].append(i)
        held |= one
    out = None
    for numbers in batches:
        attrs = sorted(set().union(*(sets[i] for i in numbers)))
        cols = [f"__a{i}" for i in range(len(attrs))]
        rows = df.select(*[F.col(b).alias(k) for b, k in zip(by, keys)], *[F.col(a).alias(c) for a, c in zip(attrs, cols)], F.lit(1).alias("__one"))
        if len(numbers) == 1:
            groups = rows.dropna(subset=cols) if cols else rows
            one = groups.groupBy(*keys, *cols).agg(F.count("__one").alias("__n")).groupBy(*keys).agg(squares("__n").alias("supp")).select(*keys, F.lit(numbers[0]).alias("set"), "supp")
        else:
            at = dict(zip(attrs, cols))
            grouped = rows.groupingSets([[F.col(c) for c in (*keys, *(at[a] for a in sorted(sets[i])))] for i in numbers], *[F.col(c) for c in (*keys, *cols)])
            sums = grouped.agg(F.count("__one").alias("__n"), *[F.grouping(c).alias(f"__g{c}") for c in cols])
            for c in cols:  # a null agrees with nothing
                sums = sums.filter((F.col(f"__g{c}") == 1) | F.col(c).isNotNull())
            left_out = sum((F.col(f"__g{c}").cast("long") * (1 << i) for i, c in enumerate(cols)), F.lit(0).cast("long"))
            table = df.sparkSession.createDataFrame([(sum(1 << k for k, a in enumerate(attrs) if a not in sets[i]), i) for i in numbers], "__s long, set int")
            one = sums.groupBy(*keys, left_out.alias("__s")).agg(squares("__n").alias("supp")).join(F.broadcast(table), "__s").select(*keys, "set", "supp")
        out = one if out is None else out.unionByName(one)
    return out.select(*[F.col(k).alias(b) for b, k in zip(by, keys)], F.col("set").cast("int").alias("set"), "supp")


def confidences(df: DataFrame, rules: Iterable[tuple[list[str], str]]) -> DataFrame:
    """(body, head, body_supp, supp, conf) of equality rules on one relation.

    Bodies, and bodies with their heads, are attribute sets; the distinct ones are counted together.
    """
    rules = [(list(b), h) for b, h in rules]
    sets = sorted({frozenset(x) for b, h in rules for x in (b, [*b, h])}, key=lambda s: (len(s), sorted(s)))
    number = {s: i for i, s in enumerate(sets)}
    counted = set_squares(df, sets)
    table = df.sparkSession.createDataFrame([(i, " & ".join(b), h, number[frozenset(b)], number[frozenset([*b, h])]) for i, (b, h) in enumerate(rules)], "__i int, body string, head string, __b int, __both int")
    # Both tables have a row a rule or a set.
    asked = table.select("__i", "body", "head", F.explode(F.array(F.struct(F.col("__b").alias("set"), F.lit(0).alias("which")), F.struct(F.col("__both").alias("set"), F.lit(1).alias("which")))).alias("x")).select("__i", "body", "head", "x.*")
    met = asked.join(F.broadcast(counted), "set", "left")
    part = lambda k: F.coalesce(F.max(F.when(F.col("which") == k, F.col("supp"))), F.lit(0)).cast(BIG)
    return met.groupBy("__i", "body", "head").agg(part(0).alias("body_supp"), part(1).alias("supp")).select("body", "head", "body_supp", "supp").withColumn("conf", confidence())


def confidence(supp: str = "supp", body: str = "body_supp") -> Column:
    return F.try_divide(F.col(supp).cast("double"), F.col(body).cast("double"))


# --------------------------------------------------------------------------------------
# Any body


class SupportPlanner:
    """Chooses a counting kernel for a rule and builds its DataFrame."""

    def __init__(self, cat: Catalog, stores: dict[str, DataFrame] | None = None, mode: str = "ordered") -> None:
        if mode not in ("ordered", "all", "unordered"):
            raise ValueError(mode)
        self.cat, self.stores, self.mode = cat, stores or {}, mode

    def kernel(self, rule: Rule, preds: Iterable[Predicate]) -> str:
        preds = list(preds)
        if len(rule.atoms) > 2:
            return "collective"
        if len(rule.head_vars) == 1 and len(rule.atoms) == 1:
            return "filter"
        models = [p for p in preds if isinstance(p, ModelCmp)]
        if models:
            return "collective" if any(by_value(self.stores[p.model]) for p in models) else "model"
        if len(rule.head_vars) == 1:
            return "collective"
        odd = [p for p in preds if isinstance(p, AttrCmp) and p.op == "<>"]
        if len(odd) > MOST_INEQUALITIES:
            return "collective"
        return "complement" if odd else "groups"

    def count(self, rule: Rule, preds: Iterable[Predicate]) -> DataFrame:
        """One row ``supp``: distinct valuations of the head's variables that satisfy ``preds``."""
        preds = frozenset(preds)
        return {"collective": self._collective, "filter": self._filter, "model": self._model, "complement": self._complement, "groups": self._groups}[self.kernel(rule, preds)](rule, preds)

    def measure(self, rule: Rule) -> DataFrame:
        """One row (rule, supp, body_supp, conf)."""
        both, body = self.count(rule, rule.body | {rule.head}), self.count(rule, rule.body)
        one = both.crossJoin(body.withColumnRenamed("supp", "body_supp"))  # two single rows
        return one.select(F.lit(str(rule)).alias("rule"), "supp", "body_supp", confidence().alias("conf"))

    def _halved(self, df: DataFrame) -> DataFrame:
        return df.select((F.col("supp") / 2).cast(BIG).alias("supp")) if self.mode == "unordered" else df

    def _rows(self, rule: Rule, var: str, preds: Iterable[Predicate]) -> DataFrame:
        """The variable's relation under the predicates that name it alone."""
        df = self.cat[rule.relation[var]]
        for p in preds:
            if set(p.vars) == {var} and not isinstance(p, ModelCmp):
                df = df.filter(p.to_column(lambda v, a: F.col(a)))
        return df

    def _filter(self, rule: Rule, preds: frozenset) -> DataFrame:
        return self._rows(rule, rule.atoms[0][0], preds).agg(F.count("*").cast(BIG).alias("supp"))

    def _groups(self, rule: Rule, preds: frozenset) -> DataFrame:
        (t, rt), (s, rs) = ((v, rule.relation[v]) for v in rule.head_vars)
        links = sorted(p for p in preds if isinstance(p, AttrCmp) and set(p.vars) == {t, s})
        keys = [(p.la, p.ra) if p.left == t else (p.ra, p.la) for p in links]
        left, right = self._rows(rule, t, preds), self._rows(rule, s, preds)
        own = {(type(p), p.attr, getattr(p, "op", ""), getattr(p, "value", None)) for p in preds if set(p.vars) == {t} and not isinstance(p, AttrCmp)}
        other = {(type(p), p.attr, getattr(p, "op", ""), getattr(p, "value", None)) for p in preds if set(p.vars) == {s} and not isinstance(p, AttrCmp)}
        plain = not any(isinstance(p, AttrCmp) and len(set(p.vars)) == 1 for p in preds)
        if rt == rs and own == other and plain and all(a == b for a, b in keys) and self.mode != "all":
            return self._halved(group_square(left, [a for a, _ in keys]))
        n = range(len(keys))
        lk = left.dropna(subset=[a for a, _ in keys]).groupBy(*[F.col(a).alias(f"__k{i}") for i, (a, _) in enumerate(keys)]).agg(F.count("*").alias("__cl"))
        rk = right.dropna(subset=[b for _, b in keys]).groupBy(*[F.col(b).alias(f"__k{i}") for i, (_, b) in enumerate(keys)]).agg(F.count("*").alias("__cr"))
        met = lk.join(rk, [f"__k{i}" for i in n]) if keys else lk.crossJoin(rk)  # without keys two single rows
        total = met.agg(F.coalesce(F.sum((big("__cl") * big("__cr")).cast(BIG)), F.lit(0)).cast(BIG).alias("supp"))
        if rt != rs or self.mode == "all":
            return total
        self_met = self._rows(rule, t, preds)
        for p in preds:
            if set(p.vars) == {s} and not isinstance(p, ModelCmp):
                self_met = self_met.filter(p.to_column(lambda v, a: F.col(a)))
        for a, b in keys:
            self_met = self_met.filter(F.col(a) == F.col(b))
        own_pairs = self_met.agg(F.count("*").cast(BIG).alias("own"))
        return self._halved(total.crossJoin(own_pairs).select((F.col("supp") - F.col("own")).cast(BIG).alias("supp")))

    def _complement(self, rule: Rule, preds: frozenset) -> DataFrame:
        """Inclusion and exclusion over the inequalities; both values must exist."""
        odd = sorted(p for p in preds if isinstance(p, AttrCmp) and p.op == "<>")
        rest = (preds - set(odd)) | {WildcardCmp(v, a) for p in odd for v, a in ((p.left, p.la), (p.right, p.ra))}
        out = None
        for k in range(len(odd) + 1):
            for some in combinations(odd, k):
                eq = {AttrCmp(p.left, p.la, p.right, p.ra) for p in some}
                term = self._groups(rule, frozenset(rest | eq)).select((F.col("supp") * (-1) ** k).cast(BIG).alias("supp"))
                out = term if out is None else out.unionByName(term)
        return out.agg(F.sum("supp").cast(BIG).alias("supp"))

    def pairs(self, rule: Rule, preds: frozenset) -> DataFrame:
        """(t0, s0) tuple ids of a two-variable body with a model predicate."""
        t, s = (rule.atoms[0][0], rule.atoms[1][0])
        met = None
        for p in sorted(q for q in preds if isinstance(q, ModelCmp)):
            store = self.stores[p.model].select(F.col("ltid").alias("t0" if p.left == t else "s0"), F.col("rtid").alias("s0" if p.left == t else "t0")).distinct()
            met = store if met is None else met.join(store, ["t0", "s0"])
        names = lambda v, a: F.col(f"{v}__{a}")
        wide = lambda v, tid: self._rows(rule, v, preds).select(F.col(TID).alias(tid), *[F.col(a).alias(f"{v}__{a}") for a in sorted({x for p in preds if isinstance(p, AttrCmp) for w, x in ((p.left, p.la), (p.right, p.ra)) if w == v})])
        met = met.join(wide(t, "t0"), "t0").join(wide(s, "s0"), "s0")
        for p in preds:
            if isinstance(p, AttrCmp):
                met = met.filter(p.to_column(names))
        if rule.relation[t] == rule.relation[s] and self.mode != "all":
            met = met.filter("t0 <> s0")
        return met.select("t0", "s0")

    def _model(self, rule: Rule, preds: frozenset) -> DataFrame:
        met = self.pairs(rule, preds)
        if len(rule.head_vars) == 1:
            met = met.select("t0" if rule.head_vars[0] == rule.atoms[0][0] else "s0").distinct()
        return self._halved(met.agg(F.count("*").cast(BIG).alias("supp")))

    # ---------------------------------------------------------------------------------- three and more variables

    def _collective(self, rule: Rule, preds: frozenset) -> DataFrame:
        """Join tree over the variables.

        Tuples of a head variable meet as classes: at first those with equal used values, and after each join with
        another variable those that reach the same keys of joins to come. Leaves that are no head variables only test
        that something exists, and a model predicate is one more variable over its pair store.
        """
        heads = list(rule.head_vars)
        odd = [p for p in preds if isinstance(p, AttrCmp) and p.op == "<>" and set(p.vars) == set(heads) and len(heads) == 2]
        if odd:  # an inequality of the head's own variables is a complement
            p = min(odd)
            some = preds - {p}
            exists = {WildcardCmp(p.left, p.la), WildcardCmp(p.right, p.ra)}
            whole, equal = self._collective(rule, some | exists), self._collective(rule, some | {AttrCmp(p.left, p.la, p.right, p.ra)})
            return whole.crossJoin(equal.withColumnRenamed("supp", "__eq")).select((F.col("supp") - F.col("__eq")).cast(BIG).alias("supp"))
        total = self._joined(rule, preds, heads)
        if len(heads) == 2 and rule.relation[heads[0]] == rule.relation[heads[1]] and self.mode != "all":
            return self._halved(self._less_own(rule, preds, total, heads))
        return total

    def _joined(self, rule: Rule, preds: frozenset, heads: list[str]) -> DataFrame:
        """One row ``supp``: distinct valuations of the heads, those of a tuple with itself included."""
        links = [p for p in preds if isinstance(p, AttrCmp) and len(set(p.vars)) == 2]
        stores: dict[str, DataFrame] = {}
        for i, p in enumerate(sorted(p for p in preds if isinstance(p, ModelCmp))):
            store, m = self.stores[p.model], f"__m{i}"
            if by_value(store):
                stores[m] = store.select("lkey", "rkey").distinct()
                links += [AttrCmp(p.left, KEY + p.la, m, "lkey"), AttrCmp(p.right, KEY + p.ra, m, "rkey")]
            else:
                stores[m] = store.select("ltid", "rtid").distinct()
                links += [AttrCmp(p.left, TID, m, "ltid"), AttrCmp(p.right, TID, m, "rtid")]
        used: dict[str, set[str]] = defaultdict(set)
        for p in links:
            used[p.left].add(p.la)
            used[p.right].add(p.ra)
        name = lambda v, a: f"{v}__{a}"
        frames: dict[str, DataFrame] = {}
        for v in [*(v for v, _ in rule.atoms), *stores]:
            rows = stores[v] if v in stores else self._rows(rule, v, preds)
            keep = [(F.md5(F.col(a.removeprefix(KEY)).cast("string")) if a.startswith(KEY) else F.col(a)).alias(name(v, a)) for a in sorted(used[v])]
            if v in heads:
                sig = rows.groupBy(*keep).agg(F.count("*").alias("__n")) if keep else rows.agg(F.count("*").alias("__n"))
                own = [c for c in sig.columns if c != "__n"]
                frames[v] = sig.select(*own, F.col("__n").alias(f"{v}__cnt"), (F.struct(*own) if own else F.lit(0)).alias(f"{v}__sig"))
            else:
                frames[v] = rows.select(*keep).distinct() if keep else rows.select(F.lit(1).alias(f"{v}__one")).limit(1)

        def between(a: str, b: str) -> list[AttrCmp]:
            return [p for p in links if set(p.vars) == {a, b}]

        def on(done: Iterable[str], nxt: str) -> Column | None:
            cond = None
            for p in (p for d in done for p in between(d, nxt)):
                c = p.to_column(lambda v, x: F.col(name(v, x)))
                cond = c if cond is None else cond & c
            return cond

        near = lambda v: {w for p in links if v in p.vars for w in p.vars if w != v and w in frames}
        leaf = next((v for v in frames if v not in heads and len(near(v)) <= 1), None)
        while leaf is not None:
            for other in near(leaf):
                frames[other] = self._having(frames[other], frames[leaf], other, between(leaf, other), on([other], leaf), name)
            if not near(leaf):  # nothing but its existence matters
                frames[heads[0]] = _if_any(frames[heads[0]], frames[leaf])
            del frames[leaf]
            leaf = next((v for v in frames if v not in heads and len(near(v)) <= 1), None)
        for h in heads:  # what only leaves asked for no longer tells tuples apart
            need = sorted({name(v, x) for p in links if h in p.vars and set(p.vars) <= set(frames) for v, x in ((p.left, p.la), (p.right, p.ra)) if v == h})
            if need != sorted(name(h, x) for x in used[h]):
                fewer = frames[h].groupBy(*need).agg(F.sum(f"{h}__cnt").alias("__n"))
                frames[h] = fewer.select(*need, F.col("__n").alias(f"{h}__cnt"), (F.struct(*need) if need else F.lit(0)).alias(f"{h}__sig"))
        todo, sums = list(frames), []
        while todo:
            start = next((h for h in heads if h in todo), todo[0])
            done, cur = [start], frames[start]
            todo.remove(start)
            while (nxt := self._next(todo, done, links, heads)) is not None:
                cur = cur.join(frames[nxt], on(done, nxt))
                done.append(nxt)
                todo.remove(nxt)
                # Only the heads and the keys of joins to come stay.
                later = [c for c in cur.columns if c in {name(v, x) for p in links for v, x in ((p.left, p.la), (p.right, p.ra)) if v in done and not set(p.vars) <= set(done)}]
                inside = [h for h in heads if h in done]
                cur = cur.select(*later, *[f"{h}__{k}" for h in inside for k in ("sig", "cnt")]).distinct()
                if len(inside) == 1 and todo and later:
                    cur = _classes(cur, inside[0], later)
            inside = [h for h in heads if h in done]
            if not inside:
                sums.append(cur.agg(F.least(F.count("*"), F.lit(1)).cast(BIG).alias("__s")))
                continue
            cur = cur.select(*[f"{h}__{k}" for h in inside for k in ("sig", "cnt")]).distinct()
            product = big(f"{inside[0]}__cnt") if len(inside) == 1 else big(f"{inside[0]}__cnt") * big(f"{inside[1]}__cnt")
            sums.append(cur.agg(F.coalesce(F.sum(product.cast(BIG)), F.lit(0)).cast(BIG).alias("__s")))
        met = sums[0].withColumnRenamed("__s", "supp")
        for one in sums[1:]:  # parts that nothing links multiply; each is one row
            met = met.crossJoin(one).select((F.col("supp") * F.col("__s")).cast(BIG).alias("supp"))
        return met

    @staticmethod
    def _next(todo: list[str], done: list[str], links: list[AttrCmp], heads: list[str]) -> str | None:
        """The variable to join next: one that an equality links, and the other head as late as can be."""
        open_ = [(v in heads, all(p.op != "=" for p in links if v in p.vars and set(p.vars) & set(done)), v) for v in todo if any(set(p.vars) & set(done) and v in p.vars for p in links)]
        return min(open_)[2] if open_ else None

    @staticmethod
    def _having(frame: DataFrame, leaf: DataFrame, other: str, by: list[AttrCmp], cond: Column, name) -> DataFrame:
        """The rows of ``frame`` that some row of ``leaf`` meets."""
        if len(by) == 1 and by[0].op == "<>":  # some other value: not a join, but a look at the least and the largest
            p = by[0]
            mine, theirs = (name(p.left, p.la), name(p.right, p.ra)) if p.left == other else (name(p.right, p.ra), name(p.left, p.la))
            ends = leaf.agg(F.min(theirs).alias("__lo"), F.max(theirs).alias("__hi"))
            return frame.crossJoin(ends).filter((F.col(mine) != F.col("__lo")) | (F.col(mine) != F.col("__hi"))).select(*frame.columns)
        return frame.join(leaf, cond, "left_semi")

    def _less_own(self, rule: Rule, preds: frozenset, total: DataFrame, heads: list[str]) -> DataFrame:
        """Ordered pairs: without those of a tuple with itself, counted by the rule with both heads one variable."""
        a, b = heads
        folded = Rule(tuple(x for x in rule.atoms if x[0] != b), frozenset(p.renamed({b: a}) for p in preds), WildcardCmp(a, TID))
        trivial = {p for p in folded.body if isinstance(p, AttrCmp) and (p.left, p.la) == (p.right, p.ra)}
        own = SupportPlanner(self.cat, self.stores, "all")._collective(folded, frozenset(folded.body - trivial) | {WildcardCmp(p.left, p.la) for p in trivial})
        return total.crossJoin(own.withColumnRenamed("supp", "__own")).select((F.col("supp") - F.col("__own")).cast(BIG).alias("supp"))


def by_value(store: DataFrame) -> bool:
    """Whether a pair store names values and not tuples."""
    return "lkey" in store.columns


def _if_any(frame: DataFrame, other: DataFrame) -> DataFrame:
    """``frame`` if ``other`` has a row, else nothing."""
    some = other.limit(1).agg(F.count("*").alias("__some"))
    return frame.crossJoin(some).filter("__some > 0").select(*frame.columns)


def _classes(cur: DataFrame, head: str, later: list[str]) -> DataFrame:
    """Tuples of ``head`` that reach the same rows of ``later`` become one class, with the sum of their numbers.

    A set of rows is told by its size, and by the exclusive or and the sum of two independent 64-bit hashes of its rows.
    """
    sig, cnt = f"{head}__sig", f"{head}__cnt"
    values = [x for c in later for x in (F.col(c).isNull(), F.col(c))]
    sets = cur.groupBy(sig, cnt).agg(F.count("*").alias("__k"), F.bit_xor(F.xxhash64(F.lit(1), *values)).alias("__x"), F.sum(F.xxhash64(F.lit(2), *values).cast(BIG)).cast(BIG).alias("__y"))
    classes = sets.groupBy("__k", "__x", "__y").agg(F.min(sig).alias("__rep"), F.sum(cnt).alias("__cnt"))
    met = cur.join(classes, F.col(sig) == F.col("__rep"))
    return met.select(*later, F.struct("__k", "__x", "__y").alias(sig), F.col("__cnt").alias(cnt))


def threshold(ratio: float, n_left: int, n_right: int | None = None) -> int:
    """Least support: a ratio of all pairs of the head's relations, or of the tuples for a one-variable head."""
    return max(1, math.ceil(ratio * (n_left * n_right if n_right is not None else n_left)))


def valid(measured: DataFrame, sigma: int, delta: float) -> DataFrame:
    return measured.filter((F.col("supp") >= sigma) & (F.col("conf") >= delta))


def upper_bound(cat: Catalog, rule: Rule, planner: SupportPlanner) -> DataFrame:
    """One row ``bound``: the least support of a single predicate bounds the rule's (extending a body only loses pairs)."""
    out = None
    for p in sorted(rule.body | {rule.head}, key=str):
        one = planner.count(rule, {p})
        out = one if out is None else out.unionByName(one)
    return out.agg(F.min("supp").alias("bound"))
