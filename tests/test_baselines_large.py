"""The evidence-set baselines go on beyond the rows that are compared pair by pair."""

from rulesieve.operators import baselines as B
from rulesieve.operators import evidence as E


def test_baselines_beyond_most_rows_find_the_same(spark):
    df = spark.range(60).selectExpr("id AS __tid", "id % 6 AS k", "if(id % 6 % 2 = 0, 'even', 'odd') AS par", "if(id % 5 = 0, null, id div 9) AS w")
    attrs = ["k", "par", "w"]
    assert sorted(map(tuple, E.evidence_all_pairs(df, attrs, 59).collect())) == sorted(map(tuple, E.evidence_all_pairs(df, attrs, 60).collect()))
    assert B.mine_dc_evidence(df, attrs, most_rows=10) == B.mine_dc_evidence(df, attrs)
    found = B.mine_rules_evidence(df, attrs, ["par"], [("k", "2")], 1, 0.9, 2, most_rows=10)
    assert found == B.mine_rules_evidence(df, attrs, ["par"], [("k", "2")], 1, 0.9, 2) and found
