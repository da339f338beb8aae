"""Joins and entry points."""

from pyspark.sql import functions as F

from dagview.operators.joins import asof_join, range_join, salted_join


def test_range_join(spark):
    a, b = spark.range(50).withColumnRenamed("id", "v"), spark.createDataFrame([(3, 9), (40, 41)], "lo long, hi long")
    got = {(r["v"], r["lo"]) for r in range_join(a, b, "v", "lo", "hi", 8).collect()}
    assert got == {(v, lo) for lo, hi in ((3, 9), (40, 41)) for v in range(lo, hi + 1)}


def test_asof_join(spark):
    a = spark.createDataFrame([(1, 5), (1, 9), (2, 1)], "k long, at long")
    b = spark.createDataFrame([(1, 4, "x"), (1, 9, "y"), (2, 3, "z")], "k long, since long, p string")
    assert sorted((r["k"], r["at"], r["p"]) for r in asof_join(a, b, "k", "at", "since", ["p"]).collect()) == [(1, 5, "x"), (1, 9, "y"), (2, 1, None)]


def test_salted_join_keeps_all_rows(spark):
    a = spark.range(300).select((F.col("id") % 3).alias("k"), "id")
    b = spark.createDataFrame([(0, "a"), (1, "b")], "k long, p string")
    assert salted_join(a, b, "k", 4, F.col("k") == 0).count() == 200


def test_entry_points():
    import __spark_entry__ as e

    q, o = e.queries(), e.oracle_sql()
    assert set(o) <= set(q) and len(q) > 120


def test_plans_prune_and_push_down(spark):
    from dagview.session import table

    df = table(spark, "/root/testdata/sf0.001", "part").where("p_brand = 'Brand#1'").select("p_partkey")
    plan = df._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(p_brand), EqualTo(p_brand,Brand#1)]" in plan and "ReadSchema: struct<p_partkey:bigint,p_brand:string>" in plan
