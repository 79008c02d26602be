import pytest

from rolegraph.sql.register import induce_roles, register


def test_sql_surface(spark, sf):
    register(spark, sf)
    assert spark.sql("SELECT count(*) AS n FROM threshold_steps()").first()["n"] == 1440
    assert spark.sql("SELECT abs_max(x) AS m FROM VALUES (0.2D), (-0.7D), (0.5D) t(x)").first()["m"] == pytest.approx(-0.7)
    spark.sql("SELECT * FROM order_roles WHERE verb IN ('0', '1')").createOrReplaceTempView("few")
    assert induce_roles(spark, "few", "baseline").count() == spark.table("few_roles").count() > 0


def test_plans_have_no_pairs_of_instances(spark, sf):
    from rolegraph.workloads import catalogue

    for name in ("agglomerative_cosine", "eval_baseline", "pair_cosine_lex"):
        plan = catalogue.queries()[name](spark, sf)._jdf.queryExecution().executedPlan().toString()
        assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
    base = catalogue.queries()["eval_baseline"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<l_orderkey" in base


def test_oracles_belong_to_queries():
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())
