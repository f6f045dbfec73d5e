"""Stores of value pairs: the same counts as stores of tuple pairs, without listing copies."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from rulesieve.model import ModelCmp, Rule, same
from rulesieve.operators import pair_models as M
from rulesieve.operators import similar as N
from rulesieve.operators import support as U
from rulesieve.sources.catalog import Catalog


def _texts():
    rng = np.random.default_rng(4)
    base = [[f"w{k}" for k in rng.integers(0, 60, rng.integers(1, 30))] for _ in range(30)]
    texts = [" ".join(t) for t in base] + [" ".join(["Another", "beginning", *t]) for t in base] + [" ".join(t[: len(t) // 2 + 1]) for t in base]
    return [*texts, "", "", None, *texts[:9], *texts[:5]]


@pytest.mark.parametrize("least", [0.3, 0.5, 0.8, 1.0])
def test_similar_texts_equal_brute_force(spark, monkeypatch, least):
    for name, small in (("FREQUENT", 20), ("BITMAP_WORDS", 150), ("BLOCK_HASHES", 300), ("PAIRS", 50), ("WORDS", 64)):
        monkeypatch.setattr(N, name, small)
    texts = sorted({t for t in _texts() if t is not None})
    sets = [set(t.lower().split(" ")) for t in texts]
    want = {(a, b): len(x & y) / len(x | y) for a, x in zip(texts, sets) for b, y in zip(texts, sets) if len(x & y) / len(x | y) >= least}
    df = Catalog(spark).add("r", spark.createDataFrame(list(enumerate(_texts())), "id int, text string"), ["id"])["r"]
    names = {r.k: r.text for r in df.filter("text is not null").select("text", F.md5("text").alias("k")).collect()}
    got = {(names[r.lkey], names[r.rkey]): r.score for r in N.similar_texts(df, "text", least).collect()}
    assert got == want


def test_value_stores_count_as_tuple_stores_do(spark):
    rows = [(i, t, i % 3, None if i % 7 == 0 else i % 2) for i, t in enumerate(_texts())]
    cat = Catalog(spark).add("r", spark.createDataFrame(rows, "id int, text string, g int, h int"), ["id"])
    atoms = (("t", "r"), ("s", "r"))
    for model in (M.jaccard_model(0.5), M.edit_model(1)):
        like = ModelCmp(model.name, "t", "text", "s", "text")
        listed = {model.name: M.model_pairs(cat, model, ("r", "text"))}
        for within in ((), ("g", "h")):
            named = {model.name: M.value_pairs(cat, model, ("r", "text"), within)}
            for body, head in ((({like, same("g"), same("h")}), same("text")), ({same("g"), same("h")}, like)):
                rule = Rule(atoms, frozenset(body), head)
                for mode in ("ordered", "unordered"):
                    a, b = (U.SupportPlanner(cat, x, mode).measure(rule).select("supp", "body_supp").first() for x in (listed, named))
                    assert a == b and b.body_supp > 0


def test_copies_are_counted_and_not_listed(spark):
    df = spark.range(3000).selectExpr("id", "if(id < 2990, 'one text', 'one text more') AS text", "id % 2 AS g")
    cat = Catalog(spark).add("r", df, ["id"])
    store = M.value_pairs(cat, M.jaccard_model(0.5), ("r", "text"))
    assert store.count() == 4
    rule = Rule((("t", "r"), ("s", "r")), frozenset({ModelCmp("jaccard@0.5", "t", "text", "s", "text")}), same("g"))
    got = U.SupportPlanner(cat, {"jaccard@0.5": store}).measure(rule).first()
    assert (int(got.supp), int(got.body_supp)) == (2 * 1500 * 1499, 3000 * 2999)
