"""Writers, streaming batches, the labeler object and the Bayesian clusterers."""

from collections import Counter, defaultdict
from itertools import combinations
from math import lgamma, log

import pytest
from pyspark.sql import functions as F

from rolegraph.api import RoleInducer
from rolegraph.graph.keys import syntactic_key
from rolegraph.graph.layers import multi_layer_edges
from rolegraph.io.sinks import write_assignment, write_edges, write_report
from rolegraph.io.sources import read_instances
from rolegraph.partition.agglomerate import agglomerate, agglomerate_raw
from rolegraph.partition.bayes import bayes_cluster
from rolegraph.partition.single_layer import single_layer
from rolegraph.prep.arguments import identify_arguments
from rolegraph.prep.normalise import drop_split_roles, normalise_tokens
from rolegraph.prep.planted import order_roles
from rolegraph.prep.shallow import shallow_parse
from rolegraph.operators.relational import stratified_sample
from rolegraph.streaming.frames import event_instances, recluster_batch, running_counts, stream_stats, tumbling_counts, with_customers


@pytest.fixture(scope="module")
def keyed(spark, sf):
    return syntactic_key(order_roles(spark, sf)).where("verb IN ('0', '1')").cache()


def groups(df):
    """Clusters as sets of instances, whatever they are called."""
    found = defaultdict(set)
    for r in df.collect():
        found[r["verb"], r["cluster"]].add(r["instance_id"])
    return {frozenset(x) for x in found.values()}


def test_writers(spark, keyed, tmp_path):
    edges = multi_layer_edges(keyed.where("verb = '0'"))
    write_edges(edges, f"{tmp_path}/edges")
    back = spark.read.parquet(f"{tmp_path}/edges")
    assert {x.name for x in (tmp_path / "edges").iterdir() if x.is_dir()} == {f"layer={r['layer']}" for r in edges.select("layer").distinct().collect()}
    assert back.count() == edges.count()
    report = keyed.groupBy("verb").agg(F.count("*").alias("n"))
    for form in ("json", "csv", "parquet"):
        write_report(report, f"{tmp_path}/{form}", form)
        read = spark.read.option("header", True).option("inferSchema", True).csv(f"{tmp_path}/csv") if form == "csv" else spark.read.format(form).load(f"{tmp_path}/{form}")
        assert {str(r["verb"]): r["n"] for r in read.collect()} == {r["verb"]: r["n"] for r in report.collect()}
    spark.sql(f"CREATE DATABASE surface LOCATION '{tmp_path}/db'")
    try:
        write_assignment(keyed.select("instance_id", "verb", "cluster"), "surface.assigned", 4)
        assert groups(spark.table("surface.assigned")) == groups(keyed)
        plan = spark.table("surface.assigned").groupBy("verb").count()._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan  # the buckets serve the grouping
    finally:
        spark.sql("DROP DATABASE surface CASCADE")


def test_batches_recluster_the_verbs_they_touch(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet")
    first, second = events.where("event_id % 2 = 0"), events.where("event_id % 2 = 1 AND user_id % 10 < 3")
    results = []
    run = recluster_batch(f"{tmp_path}/store", lambda df: results.append(groups(df)))
    run(first, 0)
    run(second, 1)
    whole = lambda df: groups(agglomerate(syntactic_key(event_instances(df).withColumn("frame_id", F.lit(None).cast("long")))))
    assert results[0] == whole(first)
    assert results[1] == whole(first.union(second).where("user_id % 10 < 3"))


@pytest.mark.parametrize("form", ["parquet", "json", "csv"])
def test_instances_come_back_from_files(spark, sf, tmp_path, form):
    inst = order_roles(spark, sf).where("verb = '0'")
    odd = inst.limit(1).withColumns({"instance_id": F.lit("odd"), "head": F.lit('a "b", c'), "gold": F.lit(None).cast("string"), "prep": F.lit("")})
    whole = inst.unionByName(odd)
    write_report(whole, f"{tmp_path}/out", form)
    back = read_instances(spark, f"{tmp_path}/out", form)
    assert back.columns == whole.columns and back.exceptAll(whole).isEmpty() and whole.exceptAll(back).isEmpty()


def drain(df, mode, path, name="out"):
    """Runs a stream over all that has come, from its checkpoint on; gives what this run wrote, as a table."""
    save = lambda batch, _: batch.write.mode("append").parquet(f"{path}/{name}")
    q = df.writeStream.outputMode(mode).option("checkpointLocation", f"{path}/mark").trigger(availableNow=True).foreachBatch(save).start()
    assert q.awaitTermination(120) and q.exception() is None
    return df.sparkSession.read.schema(df.schema).parquet(f"{path}/{name}")


def test_state_survives_batches_and_counts_late_rows(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet")
    cut = events.selectExpr("percentile_approx(unix_micros(cast(ts as timestamp)), 0.5)").first()[0]
    is_new = F.unix_micros(F.col("ts").cast("timestamp")) >= cut
    events.where(is_new).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(events.schema).parquet(f"{tmp_path}/in")
    first = drain(running_counts(stream), "update", tmp_path, "first")
    batch = lambda df: {(r["verb"], r["head"]): r["n"] for r in event_instances(df).groupBy("verb", "head").agg(F.count("*").alias("n")).collect()}
    now = {(r["verb"], r["head"]): (r["n"], r["late"]) for r in first.collect()}
    assert now == {k: (n, 0) for k, n in batch(events.where(is_new)).items()}
    events.where(~is_new).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")  # older rows come after newer ones
    second = drain(running_counts(stream), "update", tmp_path, "second")
    newest = {(r["verb"], r["head"]): r["t"] for r in event_instances(events.where(is_new)).groupBy("verb", "head").agg(F.max(F.unix_micros(F.col("ts").cast("timestamp"))).alias("t")).collect()}
    want = {k: [n, 0] for k, n in batch(events.where(is_new)).items()}
    touched = set()
    for r in event_instances(events.where(~is_new)).select("verb", "head", F.unix_micros(F.col("ts").cast("timestamp")).alias("t")).collect():
        k = (r["verb"], r["head"])
        touched.add(k)
        want.setdefault(k, [0, 0])[k in newest and r["t"] < newest[k] - 1_800_000_000] += 1
    found = {(r["verb"], r["head"]): [r["n"], r["late"]] for r in second.collect()}
    assert found == {k: want[k] for k in touched} and sum(late for _, late in found.values())


def test_append_complete_and_static_side(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet")
    events.repartition(3).write.parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(events.schema).parquet(f"{tmp_path}/in")
    customers = spark.read.parquet(f"{sf}/customer.parquet").where("c_custkey % 2 = 0")
    rows = lambda df: Counter(tuple(r) for r in df.collect())
    joined = drain(with_customers(stream, customers), "append", f"{tmp_path}/joined")
    assert rows(joined) == rows(with_customers(events, customers)) and 0 < joined.where("c_mktsegment IS NULL").count() < joined.count()
    timed = events.withColumn("ts", F.col("ts").cast("timestamp"))
    whole = rows(drain(stream_stats(stream), "complete", f"{tmp_path}/all"))
    assert set(whole) == set(rows(tumbling_counts(timed)))
    closed = rows(drain(stream_stats(stream), "append", f"{tmp_path}/closed"))
    assert closed and not closed - rows(tumbling_counts(timed))  # a window is written once, when the watermark has passed it
    assert len({k[:3] for k in closed}) == len(closed)


def test_stratified_sample(spark, sf):
    o = spark.read.parquet(f"{sf}/orders.parquet")
    take = lambda df: {r["o_orderkey"] for r in stratified_sample(df, ["o_orderpriority"], "o_orderkey", 7, seed=3).collect()}
    assert take(o) == take(o.repartition(9)) and len(take(o)) == 7 * o.select("o_orderpriority").distinct().count()
    assert stratified_sample(o, ["o_orderpriority"], "o_orderkey", 10**6).count() == o.count()


def test_labeler_on_parsed_sentences(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").where("lang = 'en'")
    sentences = shallow_parse(docs, "en").cache()
    found = RoleInducer().fit_assign(sentences)
    assert found.select("instance_id").exceptAll(identify_arguments(normalise_tokens(sentences)).select("instance_id")).isEmpty()
    assert found.count() == identify_arguments(normalise_tokens(sentences)).count() and found.where("role IS NULL").isEmpty()


def test_split_roles_are_dropped(spark):
    df = spark.createDataFrame([("a", "A0"), ("b", "C-A1"), ("c", "R-A0"), ("d", None), ("e", "AM-C-R")], "id string, gold string")
    assert {r["id"] for r in drop_split_roles(df).collect()} == {"a", "d", "e"}


def test_lone_clusters_cost_what_the_walk_says(keyed):
    one = keyed.withColumn("cluster", F.lit("k"))
    cost = lambda **o: {(r["verb"], r["a"]): r["n"] for r in agglomerate_raw(one, **o).where("kind IN ('map', 'cost') AND a <> 'effective_steps'").collect()}
    assert cost() == cost(jump=False)


@pytest.mark.parametrize("coupled", [False, True])
def test_no_join_of_two_bayes_clusters_gains(keyed, coupled):
    """Factored clusters are a local optimum of the posterior; both forms keep every instance and never split a key."""
    alpha, beta = 1.0, 0.1
    before = {r["instance_id"]: r for r in keyed.collect()}
    after = bayes_cluster(keyed, coupled=coupled).select("instance_id", "verb", "cluster").collect()
    assert {r["instance_id"] for r in after} == set(before)
    for verb in "01":
        owners = defaultdict(set)
        for r in before.values():
            if r["verb"] == verb:
                owners[r["head"]].add(r["cluster"])
        shared = {h for h, c in owners.items() if len(c) > 1}
        keys, heads, frames, size = defaultdict(set), defaultdict(Counter), defaultdict(Counter), Counter()
        for r in after:
            if r["verb"] == verb:
                was = before[r["instance_id"]]
                keys[r["cluster"]].add(was["cluster"])
                heads[r["cluster"]][was["head"]] += was["head"] in shared
                frames[r["cluster"]][was["frame_id"]] += 1
                size[r["cluster"]] += 1
        assert sum(map(len, keys.values())) == len(set().union(*keys.values()))  # a key is never split

        def fit(c):
            return lgamma(len(shared) * beta) - lgamma(sum(c.values()) + len(shared) * beta) + sum(lgamma(n + beta) - lgamma(beta) for n in c.values() if n)

        for a, b in combinations(keys, 2):
            crowded = sum(frames[a][f] + frames[b][f] for f in frames[a].keys() & frames[b].keys()) / (size[a] + size[b]) > 0.05
            gain = fit(heads[a] + heads[b]) - fit(heads[a]) - fit(heads[b]) + lgamma(len(keys[a]) + len(keys[b])) - lgamma(len(keys[a])) - lgamma(len(keys[b])) - log(alpha)
            assert coupled or crowded or gain <= 1e-6


def test_single_layer_keeps_keys_of_one_vertex_together(keyed):
    one, two = groups(single_layer(keyed)), groups(single_layer(keyed.repartition(5)))
    assert one == two and sum(map(len, one)) == keyed.count()
    where = {i: g for g in one for i in g}
    vertex = defaultdict(set)
    for r in keyed.collect():
        vertex[r["verb"], r["head"], r["pos"], r["cluster"]].add(where[r["instance_id"]])
    assert all(len(x) == 1 for x in vertex.values())
