"""Constant patterns: templates with wildcards are mined on a sample, and their constants are read off all data.

A template asks only that values exist; recovering its constants groups all data by the wildcards' attributes, so one
row of one aggregate is one vector of constants with its supports, whatever their number.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass
from functools import reduce
from itertools import combinations
from operator import and_

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import AttrCmp, ConstCmp, Rule, WildcardCmp
from ..sources.catalog import TID
from .support import ATTRIBUTES_A_SCAN, BIG, SETS_A_SCAN, big, confidence, set_squares


@dataclass(frozen=True)
class Template:
    """``equal``: attributes both tuples agree on; ``fixed``: attributes that get a constant; ``head``: attribute that
    both agree on, or that gets a constant itself (``head_fixed``); ``unary``: about single tuples."""

    relation: str
    equal: tuple[str, ...]
    fixed: tuple[str, ...]
    head: str
    head_fixed: bool = False

    @property
    def unary(self) -> bool:
        return self.head_fixed and not self.equal

    def rule(self) -> Rule:
        """As a rule with wildcards."""
        if self.unary:
            return Rule((("t", self.relation),), frozenset(WildcardCmp("t", a) for a in self.fixed), WildcardCmp("t", self.head))
        body = {AttrCmp("t", a, "s", a) for a in self.equal} | {WildcardCmp(v, a) for a in self.fixed for v in "ts"}
        return Rule((("t", self.relation), ("s", self.relation)), frozenset(body), AttrCmp("t", self.head, "s", self.head))

    def instance(self, values: Sequence[object], head_value: object = None) -> Rule:
        if self.unary:
            return Rule((("t", self.relation),), frozenset(ConstCmp("t", a, v) for a, v in zip(self.fixed, values)), ConstCmp("t", self.head, head_value))
        body = {AttrCmp("t", a, "s", a) for a in self.equal} | {ConstCmp(w, a, v) for a, v in zip(self.fixed, values) for w in "ts"}
        return Rule((("t", self.relation), ("s", self.relation)), frozenset(body), AttrCmp("t", self.head, "s", self.head))


def frequent_constants(df: DataFrame, attrs: Sequence[str], min_freq: float = 0.2) -> DataFrame:
    """(attr, value, n): values that at least ``min_freq`` of the rows hold; all attributes in one pass."""
    items = df.select(F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(a).cast("string").alias("value")) for a in attrs])).alias("x")).select("x.*")
    counted = items.groupBy("attr", "value").agg(F.count("*").alias("n"))
    totals = items.groupBy("attr").agg(F.count("*").alias("all"))
    return counted.join(F.broadcast(totals), "attr").filter("value is not null").filter(F.col("n") >= F.lit(min_freq) * F.col("all")).select("attr", "value", "n")


def itemset_counts(df: DataFrame, attrs: Sequence[str], max_size: int) -> DataFrame:
    """(items, size, n): rows in which all of a set of attributes exist; one scan, one row a set."""
    sets = [c for k in range(1, max_size + 1) for c in combinations(attrs, k)]
    sums = []
    for c in sets:
        cond = F.col(c[0]).isNotNull()
        for a in c[1:]:
            cond = cond & F.col(a).isNotNull()
        sums.append(F.count_if(cond).alias(",".join(c)))
    wide = df.agg(*sums)
    return wide.select(F.explode(F.array(*[F.struct(F.lit(",".join(c)).alias("items"), F.lit(len(c)).alias("size"), F.col(f"`{','.join(c)}`").alias("n")) for c in sets])).alias("x")).select("x.*")


def free_itemsets(df: DataFrame, attrs: Sequence[str], min_count: int = 1, max_size: int = 2) -> DataFrame:
    """Item sets (attr=value) of which no proper subset has the same support, as (items, size, n).

    Counted level by level; a set is free if every set with one item less is strictly more frequent.
    """
    out, levels = None, {}
    total = df.count()
    for k in range(1, max_size + 1):
        for c in combinations(attrs, k):
            g = df.dropna(subset=list(c)).groupBy(*c).agg(F.count("*").alias("n")).filter(F.col("n") >= min_count)
            keep = g.filter(F.col("n") < total) if k == 1 else g
            for drop in c if k > 1 else ():
                rest = [a for a in c if a != drop]
                keep = keep.join(levels[tuple(rest)].withColumnRenamed("n", "up"), rest).filter("n < up").drop("up")
            levels[c] = g
            items = F.concat_ws(" & ", *[F.concat(F.lit(f"{a}="), F.col(a).cast("string")) for a in c])
            one = keep.select(items.alias("items"), F.lit(k).alias("size"), "n")
            out = one if out is None else out.unionByName(one)
    return out


#: Constants of an attribute that are told apart before templates are counted.
MOST_CONSTANTS = 1_000


def constants_of(df: DataFrame, attrs: Sequence[str], least_rows: float) -> dict[str, list[str]]:
    """Each attribute's values (as text) that at least ``least_rows`` rows hold; attributes with very many are left out."""
    items = df.select(F.explode(F.array(*[F.struct(F.lit(i).alias("i"), F.col(a).cast("string").alias("v")) for i, a in enumerate(attrs)])).alias("x")).select("x.*").filter("v is not null")
    often = items.groupBy("i", "v").agg(F.count("*").alias("n")).filter(F.col("n") >= least_rows).persist()
    many = {attrs[r.i] for r in often.groupBy("i").agg(F.count("*").alias("n")).filter(F.col("n") > MOST_CONSTANTS).collect()}
    out: dict[str, list[str]] = {a: [] for a in attrs}
    for r in often.filter(~F.col("i").isin([i for i, a in enumerate(attrs) if a in many])).collect():
        out[attrs[r.i]].append(r.v)
    often.unpersist()
    return {a: sorted(v) for a, v in out.items() if a not in many}


def template_items(df: DataFrame, templates: Sequence[Template], constants: dict[str, list[str]] | None = None) -> DataFrame:
    """(k, unary, fixed, equal, head, n): each template's number, and its values as text with the number of rows that hold them.

    Rows that miss a fixed or equal value are left out, as are rows with a fixed value that is not among an attribute's
    ``constants``. Rows are summed up by all attributes at once, then by the templates' attribute sets (grouping sets), and
    only what is left meets the templates of its set.
    """
    constants = constants or {}
    batches: list[list[int]] = []
    held: set[str] = set()
    sets: set[frozenset[str]] = set()
    for k, t in enumerate(templates):
        one = frozenset([*t.fixed, *t.equal, t.head])
        if not batches or len(sets | {one}) > SETS_A_SCAN or len(held | one) > ATTRIBUTES_A_SCAN:
            batches.append([])
            held, sets = set(), set()
        batches[-1].append(k)
        held |= one
        sets.add(one)
    out = None
    for numbers in batches:
        own = {k: (templates[k], frozenset([*templates[k].fixed, *templates[k].equal, templates[k].head])) for k in numbers}
        attrs = sorted(set().union(*(x for _, x in own.values())))
        at = {a: i for i, a in enumerate(attrs)}
        cols = [f"__a{i}" for i in range(len(attrs))]
        rows = df.select(*[F.col(a).cast("string").alias(c) for a, c in zip(attrs, cols)]).groupBy(*cols).agg(F.count("*").alias("__n"))
        asked = sorted({x for _, x in own.values()}, key=sorted)
        sums = rows.groupingSets([[F.col(cols[at[a]]) for a in sorted(x)] for x in asked], *[F.col(c) for c in cols]).agg(F.sum("__n").alias("n"), *[F.grouping(c).alias(f"__g{c}") for c in cols])
        mask = lambda names: sum(1 << at[a] for a in names)
        bits = lambda flags: sum((flag.cast("long") * (1 << i) for i, flag in enumerate(flags)), F.lit(0).cast("long"))
        known = [F.col(c).isin(constants[a]) if a in constants else F.lit(True) for a, c in zip(attrs, cols)]
        there = [F.col(c).isNotNull() for c in cols]
        told = sums.select(bits([F.col(f"__g{c}") for c in cols]).alias("__s"), "n", F.array(*cols).alias("__v"), bits(there).alias("__there"), bits([F.coalesce(x, F.lit(False)) for x in known]).alias("__known"))
        roles = [(mask(set(attrs) - x), k, t.unary, [at[a] for a in t.fixed], [at[a] for a in t.equal], at[t.head], mask({*t.fixed, *t.equal}), mask(t.fixed)) for k, (t, x) in own.items()]
        table = df.sparkSession.createDataFrame(roles, "__s long, k int, unary boolean, __f array<int>, __e array<int>, __h int, __must long, __const long")
        met = told.join(F.broadcast(table), "__s").filter((F.col("__there").bitwiseAND(F.col("__must")) == F.col("__must")) & (F.col("__known").bitwiseAND(F.col("__const")) == F.col("__const")))
        values = lambda c: F.transform(c, lambda i: F.get("__v", i))
        one = met.select("k", "unary", values("__f").alias("fixed"), values("__e").alias("equal"), F.get("__v", F.col("__h")).alias("head"), "n")
        out = one if out is None else out.unionByName(one)
    return out


def valid_templates(df: DataFrame, templates: Sequence[Template]) -> list[Template]:
    """Templates with any valuation: a tuple, or a pair that agrees on all of its attributes.

    A pair that agrees on all attributes at once stands for every template whose values it has; only the attribute sets that
    no such pair tells of are counted, by grouping sets.
    """
    if not templates:
        return []
    sets = sorted({frozenset([*t.fixed, *t.equal, t.head]) for t in templates}, key=sorted)
    there: set[frozenset] = set()
    pairs: set[frozenset] = set()
    for i in range(0, len(sets), SETS_A_SCAN):
        some = sets[i : i + SETS_A_SCAN]
        attrs = sorted(set().union(*some))
        at = {a: f"__a{k}" for k, a in enumerate(attrs)}
        alike = df.select(*[F.col(a).alias(c) for a, c in at.items()]).groupBy(*at.values()).agg(F.count("*").alias("__n"))
        have = [reduce(and_, [F.col(at[a]).isNotNull() for a in sorted(x)]) for x in some]
        row = alike.agg(*[F.max(F.when(x, F.col("__n"))).alias(f"__s{k}") for k, x in enumerate(have)]).first()
        there |= {x for k, x in enumerate(some) if row[f"__s{k}"]}
        pairs |= {x for k, x in enumerate(some) if (row[f"__s{k}"] or 0) > 1}
    left = sorted({frozenset([*t.fixed, *t.equal, t.head]) for t in templates if not t.unary} & there - pairs, key=sorted)
    if left:
        pairs |= {left[r["set"]] for r in set_squares(df, left).filter("supp > 0").collect()}
    return [t for t in templates if frozenset([*t.fixed, *t.equal, t.head]) in (there if t.unary else pairs)]


def mine_templates(sample: DataFrame, relation: str, attrs: Sequence[str], heads: Sequence[str], max_fixed: int = 1, max_equal: int = 1) -> list[Template]:
    """Templates with a valuation in the sample: wildcards only over attributes that occur together (item sets)."""
    there = {r["items"] for r in itemset_counts(sample, list(attrs), max_fixed + max_equal).filter("n > 0").collect()}
    order = {a: i for i, a in enumerate(attrs)}
    out = []
    for h in heads:
        others = [a for a in attrs if a != h]
        for kf in range(1, max_fixed + 1):
            for fixed in combinations(others, kf):
                rest = [a for a in others if a not in fixed]
                for ke in range(max_equal + 1):
                    for equal in combinations(rest, ke):
                        if ",".join(sorted([*fixed, *equal], key=order.get)) in there:
                            out.append(Template(relation, equal, fixed, h, head_fixed=not equal))
    return valid_templates(sample, out)


def qualifying(df: DataFrame, t: Template) -> DataFrame:
    """Tuples that take part in a pair agreeing on the template's equalities; all that have the values if it has none."""
    rows = df.dropna(subset=[*t.equal, *t.fixed])
    if not t.equal:
        return rows
    met = rows.groupBy(*t.equal).agg(F.count("*").alias("__n")).filter("__n > 1").drop("__n")
    return rows.join(met, list(t.equal), "left_semi")


def recover(df: DataFrame, t: Template, sigma: int, delta: float, mode: str = "qualifying") -> DataFrame:
    """(values array, head_value, supp, body_supp, conf) of the template's valid constants on all data.

    ``mode='all'`` is the naive contrast: constants are read from all tuples, not only from qualifying pairs.
    """
    rows = qualifying(df, t) if mode == "qualifying" else df.dropna(subset=[*t.equal, *t.fixed])
    vals = F.array(*[F.col(a).cast("string") for a in t.fixed])
    if t.unary:
        fine = rows.groupBy(*t.fixed, t.head).agg(F.count("*").alias("supp"))
        body = fine.groupBy(*t.fixed).agg(F.sum("supp").alias("body_supp"))
        met = fine.filter(F.col(t.head).isNotNull()).join(body, list(t.fixed)).select(vals.alias("values"), F.col(t.head).cast("string").alias("head_value"), F.col("supp").cast(BIG).alias("supp"), F.col("body_supp").cast(BIG).alias("body_supp"))
    else:
        pairs = (big("n") * (big("n") - 1)).cast(BIG)
        fine = rows.groupBy(*t.fixed, *t.equal, t.head).agg(F.count("*").alias("n"))
        group = fine.groupBy(*t.fixed, *t.equal).agg(F.sum("n").alias("n"), F.sum(F.when(F.col(t.head).isNotNull(), pairs)).alias("both"))
        met = group.groupBy(*t.fixed).agg(F.coalesce(F.sum("both"), F.lit(0)).cast(BIG).alias("supp"), F.sum(pairs).cast(BIG).alias("body_supp"))
        met = met.select(vals.alias("values"), F.lit(None).cast("string").alias("head_value"), "supp", "body_supp")
    return met.withColumn("conf", confidence()).filter((F.col("supp") >= sigma) & (F.col("conf") >= delta))


def recover_all(df: DataFrame, templates: Sequence[Template], sigma: int, delta: float, sigma_unary: int | None = None, constants: dict[str, list[str]] | None = None) -> DataFrame:
    """Every template's valid constants in one job: (template, values, head_value, supp, body_supp, conf).

    Tuples outside of qualifying pairs stand alone in their group and add no pair.
    """
    pairs = (big("n") * (big("n") - 1)).cast(BIG)
    met = None
    for some in ([t for t in templates if t.unary], [t for t in templates if not t.unary]):
        if not some:
            continue
        names = df.sparkSession.createDataFrame([(k, str(t.rule())) for k, t in enumerate(some)], "k int, template string")
        fine = template_items(df, some, constants)
        if some[0].unary:
            body = fine.groupBy("k", "fixed").agg(F.sum("n").cast(BIG).alias("body_supp"))
            one = fine.join(body, ["k", "fixed"]).filter("head is not null").select("k", F.col("fixed").alias("values"), F.col("head").alias("head_value"), F.col("n").cast(BIG).alias("supp"), "body_supp", F.lit(sigma if sigma_unary is None else sigma_unary).alias("least"))
        else:
            group = fine.groupBy("k", "fixed", "equal").agg(F.sum("n").alias("n"), F.sum(F.when(F.col("head").isNotNull(), pairs)).alias("agree"))
            one = group.groupBy("k", F.col("fixed").alias("values")).agg(F.coalesce(F.sum("agree"), F.lit(0)).cast(BIG).alias("supp"), F.sum(pairs).cast(BIG).alias("body_supp"))
            one = one.select("k", "values", F.lit(None).cast("string").alias("head_value"), "supp", "body_supp", F.lit(sigma).alias("least"))
        one = one.join(F.broadcast(names), "k")
        met = one if met is None else met.unionByName(one)
    met = met.withColumn("conf", confidence()).filter((F.col("supp") >= F.col("least")) & (F.col("conf") >= delta))
    return met.select("template", "values", "head_value", "supp", "body_supp", "conf")


@dataclass(frozen=True)
class Pattern:
    """Constants of a template that make a valid rule, with its counts."""

    template: Template
    values: tuple[str, ...]
    head_value: str | None
    supp: int
    body_supp: int

    @property
    def fixed(self) -> frozenset[tuple[str, str]]:
        return frozenset(zip(self.template.fixed, self.values))

    def within(self, other: Pattern) -> bool:
        """Whether the other rule has this one's head and all of its preconditions."""
        return (self.template.head, self.head_value) == (other.template.head, other.head_value) and set(self.template.equal) <= set(other.template.equal) and self.fixed <= other.fixed


def resume(df: DataFrame, templates: Sequence[Template], attrs: Sequence[str], sigma: int, delta: float, sigma_unary: int, least: Callable[[Template], float], max_len: int, least_rows: float = 0) -> list[Pattern]:
    """Minimal constant rules that the templates lead to on all data.

    All templates of a level are one job, in which one row is one vector of constants. Valid rows are rules and end their
    branch; rows with enough support that are not valid yet let their template grow by one more attribute, equal or
    constant, up to ``max_len`` preconditions. ``least`` bounds the support of a body, so constants are few. If no value of
    fewer than ``least_rows`` rows can reach ``least``, such values are left out before templates are counted.
    """
    constants = constants_of(df, attrs, least_rows) if least_rows > 1 else {}
    found: list[Pattern] = []
    seen, open_ = set(templates), sorted(templates, key=lambda t: str(t.rule()))
    while open_:
        by_name = {str(t.rule()): t for t in open_}
        able = [t for t in open_ if all(constants.get(a, True) for a in t.fixed)]
        rows = recover_all(df, able, sigma, 0.0, sigma_unary, constants).collect() if able else []
        grow, new = set(), []
        for r in rows:
            p = Pattern(by_name[r.template], tuple(r["values"]), r.head_value, int(r.supp), int(r.body_supp))
            if p.body_supp < least(p.template) or any(f.within(p) for f in found):
                continue
            if p.supp >= delta * p.body_supp:
                new.append(p)
            else:
                grow.add(p.template)
        found += [p for p in new if not any(q is not p and q.within(p) and not p.within(q) for q in new)]
        nxt = set()
        for t in grow:
            if len(t.equal) + len(t.fixed) < max_len:
                for a in attrs:
                    if a != t.head and a not in t.equal and a not in t.fixed:
                        order = lambda xs: tuple(sorted(xs, key=list(attrs).index))
                        nxt.add(Template(t.relation, t.equal, order([*t.fixed, a]), t.head, t.head_fixed))
                        if not t.unary:
                            nxt.add(Template(t.relation, order([*t.equal, a]), t.fixed, t.head, t.head_fixed))
        open_ = sorted(nxt - seen, key=lambda t: str(t.rule()))
        seen |= nxt
    return found


def less_redundant(rows: DataFrame) -> DataFrame:
    """Constant rows without those whose head holds for fewer of their constants already (same template family)."""
    a, b = rows.alias("a"), rows.alias("b")
    smaller = (F.size("b.values") < F.size("a.values")) & (F.size(F.array_except(F.col("b.values"), F.col("a.values"))) == 0)
    same_head = F.col("a.head_value").eqNullSafe(F.col("b.head_value"))
    return a.join(b, smaller & same_head, "left_anti")


def tableau(rows: DataFrame) -> DataFrame:
    """(template, n, rows): constants of each template as one tableau."""
    return rows.groupBy("template").agg(F.count("*").alias("n"), F.sort_array(F.collect_list(F.struct(F.col("values"), "head_value", "supp", "body_supp"))).alias("rows"))


