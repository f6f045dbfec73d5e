"""Functions for SQL and DataFrames: similarity scorers, entropy, and table functions over rules."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf

from ..model import build_tableaux, from_pattern, parse_rule, to_pattern


def _jaccard(a: pd.Series, b: pd.Series) -> pd.Series:
    """Jaccard similarity of lower-cased blank-separated tokens; null with a null side."""

    def one(x, y):
        if x is None or y is None:
            return None
        p, q = set(x.lower().split(" ")), set(y.lower().split(" "))
        return len(p & q) / len(p | q)

    return pd.Series([one(x, y) for x, y in zip(a, b)])


def _cosine(a: pd.Series, b: pd.Series) -> pd.Series:
    """Cosine of two vectors in double precision; null for null, zero or unequal ones."""

    def one(x, y):
        if x is None or y is None or len(x) != len(y):
            return None
        p, q = np.asarray(x, float), np.asarray(y, float)
        n = np.linalg.norm(p) * np.linalg.norm(q)
        return float(p @ q / n) if n else None

    return pd.Series([one(x, y) for x, y in zip(a, b)])


def _entropy(values: pd.Series) -> float:
    """Shannon entropy (bits) of a group's values, as an aggregate."""
    p = values.value_counts(normalize=True, dropna=True).to_numpy()
    return float(-(p * np.log2(p)).sum() + 0.0)


def entropy_of(df, by: list[str], attr: str):
    """The same without Python and without holding a group: counts first, then one sum over them."""
    counts = df.dropna(subset=[attr]).groupBy(*by, attr).agg(F.count("*").alias("n"))
    return counts.groupBy(*by).agg((F.log2(F.sum("n")) - F.sum(F.col("n") * F.log2("n")) / F.sum("n")).alias("entropy"))


class RuleParts:
    """Rows of a rule's predicates: ``SELECT * FROM rule_parts('r(t) & ... -> ...')``."""

    def eval(self, rule: str):
        r = parse_rule(rule)
        for p in sorted(map(str, r.body)):
            yield p, "body"
        yield str(r.head), "head"


class ExpandTableau:
    """Rules of a tableau given as one rule text a line."""

    def eval(self, rules: str):
        for t in build_tableaux(map(parse_rule, rules.splitlines())):
            for c in t.rows:
                yield str(from_pattern(type(to_pattern(t.shape))(t.shape, c)))


def register_functions(spark: SparkSession) -> None:
    """token_jaccard, vector_cosine, entropy, rule_parts and expand_tableau for SQL."""
    spark.udf.register("token_jaccard", pandas_udf(_jaccard, "double"))
    spark.udf.register("vector_cosine", pandas_udf(_cosine, "double"))
    spark.udf.register("entropy", pandas_udf(_entropy, "double"))
    spark.udtf.register("rule_parts", udtf(RuleParts, returnType="predicate string, place string"))
    spark.udtf.register("expand_tableau", udtf(ExpandTableau, returnType="rule string"))
