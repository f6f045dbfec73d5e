"""Covers, minimal rules, plans and tableaux come from the tables."""

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as e


@pytest.fixture(scope="module")
def torn(spark, sf, tmp_path_factory):
    """The smallest tables with each nation in two regions: no rule about regions holds for all pairs any more."""
    d = str(tmp_path_factory.mktemp("torn"))
    for t in ("region", "customer", "orders"):
        spark.read.parquet(f"{sf}/{t}.parquet").write.parquet(f"{d}/{t}.parquet")
    n = spark.read.parquet(f"{sf}/nation.parquet")
    n.unionByName(n.withColumn("n_regionkey", ((F.col("n_regionkey") + 1) % 5).cast(n.schema["n_regionkey"].dataType))).write.parquet(f"{d}/nation.parquet")
    return d


@pytest.mark.parametrize("name", ["cover_rules", "parallel_cover", "minimal_rules", "planner_example", "tableau_shapes"])
def test_rows_follow_the_tables(spark, sf, torn, name):
    rows = {}
    for d in (sf, torn):
        con = duckdb.connect()
        for t in ("region", "nation", "customer", "orders"):
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{d}/{t}.parquet{'/*.parquet' if d == torn else ''}'")
        got = e.queries()[name](spark, d)
        want = con.execute(f"SELECT {', '.join(got.columns)} FROM ({e.oracle_sql()[name]})").fetchall()
        rows[d] = sorted(map(tuple, got.collect()))
        assert rows[d] == sorted(want)
    if name != "planner_example":  # the orders of customers stay
        assert rows[sf] != rows[torn]
    else:
        assert {r[2] for r in rows[sf]} == {(n := con.execute("SELECT max(c * (c - 1)) FROM (SELECT count(*) AS c FROM orders GROUP BY o_custkey)").fetchone()[0]), 10 * n}
