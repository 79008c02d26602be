import pytest
from pyspark.sql import functions as F

from rolegraph.evaluate import reports
from rolegraph.evaluate.reports import _assign
from rolegraph.evaluate.significance import binomial_tail, sign_test
from rolegraph.operators.relational import interval_overlap, salted_sum
from rolegraph.partition.baseline import syntactic_baseline
from rolegraph.prep.planted import order_roles
from rolegraph.streaming.frames import event_instances, stream_stats, tumbling_counts


def test_overlap_of_equal_and_renamed_clusterings(spark, sf):
    a = syntactic_baseline(order_roles(spark, sf))
    b = a.withColumn("cluster", F.concat(F.lit("x"), "cluster"))
    for match in ("greedy", "optimal", "largest"):
        assert {r["overlap"] for r in reports.assignment_overlap(a, b, match).collect()} == {100.0}
    assert reports.overlap_bins(reports.assignment_overlap(a, b)).collect()[0]["bin"] == 11


def test_optimal_matching():
    import itertools

    import numpy as np

    rng = np.random.default_rng(1)
    for _ in range(20):
        m = rng.integers(0, 20, (rng.integers(1, 5), rng.integers(1, 5))).astype(float)
        x = m if m.shape[0] <= m.shape[1] else m.T
        best = max(sum(x[i, p[i]] for i in range(x.shape[0])) for p in itertools.permutations(range(x.shape[1]), x.shape[0]))
        assert _assign(m) == best


def test_binomial_tail():
    assert binomial_tail(10, 10) == pytest.approx(1 / 1024)
    assert binomial_tail(10, 0) == pytest.approx(1.0)
    assert binomial_tail(4, 3) == pytest.approx(5 / 16)


def test_sign_test_is_reproducible(spark, sf):
    i = order_roles(spark, sf)
    a, b = i.withColumn("cluster", F.col("gold")), syntactic_baseline(i)
    one, two = (sign_test(a, b, m=300, n_samples=12).first() for _ in range(2))
    assert one == two and one["wins"] == 12 and one["significant"]


def test_salted_sum_and_intervals(spark):
    df = spark.createDataFrame([("a", k, 1) for k in range(500)] + [("b", 1, 2)], "k string, x int, n int")
    assert {r["k"]: r["n"] for r in salted_sum(df, ["k"], "n").collect()} == {"a": 500, "b": 2}
    spans = spark.createDataFrame([(1, 1, 0, 100), (1, 2, 50, 250), (1, 3, 260, 300), (2, 4, 0, 1000)], "key long, id long, start long, end long")
    found = {(r["a_id"], r["b_id"]) for r in interval_overlap(spans, spans, "key", 60).collect()}
    assert found == {(1, 1), (1, 2), (2, 1), (2, 2), (3, 3), (4, 4)}


def test_stream_equals_batch(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet")
    rows = events.orderBy("ts", "event_id").collect()
    src = tmp_path / "in"
    for k in range(0, len(rows), 250):
        spark.createDataFrame(rows[k : k + 250], events.schema).coalesce(1).write.mode("append").parquet(str(src))
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 2).parquet(str(src))
    query = stream_stats(stream).writeStream.outputMode("complete").format("memory").queryName("stats").option("checkpointLocation", str(tmp_path / "cp")).start()
    try:
        query.processAllAvailable()
    finally:
        query.stop()
    key = lambda df: sorted(tuple(r) for r in df.select("verb", "head", F.col("start").cast("string"), "n").collect())
    assert key(spark.table("stats")) == key(tumbling_counts(events))
    assert event_instances(events).count() == events.count()
