import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from rolegraph.evaluate.clustering import evaluate
from rolegraph.graph.collapse import collapse
from rolegraph.graph.keys import FOUR_CUES, syntactic_key
from rolegraph.graph.similarity import pair_scores
from rolegraph.partition import state
from rolegraph.partition.agglomerate import agglomerate, agglomerate_raw, merge_log
from rolegraph.partition.baseline import single_cluster_assignment, singleton_assignment, syntactic_baseline
from rolegraph.partition.propagate import propagate, propagate_synchronous, propagation_graph, synchronous_sweeps
from rolegraph.partition.state import estimated_bytes
from rolegraph.partition.thresholds import ThresholdSchedule
from rolegraph.prep.planted import order_roles
from tests import reference_python as ref

COLUMNS = ["instance_id", "verb", "frame_id", "head", "pos", "cluster", "gold"]


@pytest.fixture(scope="module")
def keyed(spark, sf):
    return syntactic_key(order_roles(spark, sf), FOUR_CUES).where("verb IN ('0', '1', '2', '3')").select(*COLUMNS).cache()


def partition(rows):
    return {r["instance_id"]: (r["verb"], r["cluster"]) for r in rows}


@pytest.mark.parametrize("how", ["cosine", "avgmax"])
def test_kernels_equal_the_brute_force(keyed, how):
    rows = [r.asDict() for r in keyed.collect()]
    merged, spread = partition(agglomerate(keyed, similarity=how).collect()), partition(propagate(keyed, similarity=how).collect())
    for verb in {r["verb"] for r in rows}:
        mine = [r for r in rows if r["verb"] == verb]
        assert {k: merged[k][1] for k in (r["instance_id"] for r in mine)} == ref.agglomerate(mine, how)
        assert {k: spread[k][1] for k in (r["instance_id"] for r in mine)} == ref.propagate(mine, how)


@pytest.mark.parametrize("how, admits", [("matching", "ordered"), ("density", "ordered"), ("cosine", "strict"), ("cosine", "all_pairs"), ("avgmax", "all_pairs")])
def test_variants_equal_the_brute_force(keyed, how, admits):
    rows = [r.asDict() for r in keyed.where("verb IN ('0', '1')").collect()]
    options = {"candidates": "all_pairs"} if admits == "all_pairs" else {"size_rule": admits}
    found = partition(agglomerate(keyed.where("verb IN ('0', '1')"), similarity=how, **options).collect())
    for verb in "01":
        mine = [r for r in rows if r["verb"] == verb]
        assert {r["instance_id"]: found[r["instance_id"]][1] for r in mine} == ref.agglomerate(mine, how, admits)


@pytest.mark.parametrize("how", ["cosine", "avgmax", "density", "matching"])
def test_state_equals_dense_counts(monkeypatch, how):
    """Blocks of two values, some merges: every score equals that of a dense table, and a row counts its own entries only."""
    rng, clusters = np.random.default_rng(3), 7
    table, weight = rng.integers(0, 4, (clusters, 30)) * (rng.random((clusters, 30)) < 0.4), rng.integers(1, 5, 30)
    sizes = np.maximum(1, table.sum(axis=1))
    rows = [("v", "size", f"c{i}", None, int(sizes[i]), 1) for i in range(clusters)]
    layer, sign = ("lex", 1) if how == "cosine" else ("frame", -1)
    rows += [("v", layer, f"c{i}", f"x{j:02}", int(table[i, j]), int(weight[j])) for i in range(clusters) for j in range(30) if table[i, j]]
    monkeypatch.setattr(state, "BLOCK", 2 * clusters)
    s = state.State(pd.DataFrame(rows, columns=["verb", "kind", "cluster", "value", "n", "m"]), how, state.LAYERS)
    c, z = table.astype(float), sizes.astype(float)
    for keep, gone in ((0, 3), (5, 1), (0, 5)):
        s.merge(keep, gone)
        for x in (c, z):
            x[keep] += x[gone]
            x[gone] = 0
        for i in range(clusters):
            before = s.evaluations
            got = s.scores(layer, np.array([i]))[0]
            shared = ((table > 0).sum(axis=0) > 1) & (c[i] > 0)
            assert s.evaluations - before == shared.sum()
            for j in range(clusters):
                if i != j:
                    a, b, common = c[i], c[j], (c[i] > 0) & (c[j] > 0)
                    want = {
                        "cosine": (a * b).sum() / max(1e-300, np.sqrt((a**2).sum() * (b**2).sum())),
                        "avgmax": ((a + b) * weight)[common].sum() / max(1, z[i] + z[j]),
                        "density": (a * b * weight).sum() / max(1, z[i] * z[j]),
                        "matching": 2 * (np.minimum(a, b) * weight).sum() / max(1, z[i] + z[j]),
                    }[how]
                    assert got[j] == pytest.approx(sign * want, abs=1e-12)


@pytest.mark.parametrize("layer", ["lex", "pos", "frame"])
@pytest.mark.parametrize("how", ["avgmax", "cosine", "density"])
def test_collapsed_scores_equal_instance_scores(keyed, layer, how):
    rows = [r.asDict() for r in keyed.where("verb = '1'").collect()]
    by = {}
    for r in rows:
        by.setdefault(r["cluster"], []).append(r)
    found = {(r["k"], r["l"]): r["score"] for r in pair_scores(collapse(keyed.where("verb = '1'")), layer, how).collect()}
    for a in by:
        for b in by:
            if a < b:
                assert found.get((a, b), 0.0) == pytest.approx(ref.pair_score(by[a], by[b], layer, how), abs=1e-9)


def test_hand_case(spark):
    rows = [("v", "k", "a", 1)] * 2 + [("v", "k", "b", 2), ("v", "l", "a", 3), ("v", "l", "c", 4)]
    df = spark.createDataFrame([(*r[:3], None, r[3] + n * 0) for n, r in enumerate(rows)], "verb string, cluster string, head string, pos string, frame_id long")
    score = lambda how: pair_scores(collapse(df), "lex", how).first()["score"]
    assert [round(score(h), 6) for h in ("avgmax", "cosine", "density", "matching")] == [0.6, 0.632456, 0.333333, 0.4]
    frames = spark.createDataFrame([("v", "k", "x", None, f) for f in (1, 2, 3)] + [("v", "l", "y", None, f) for f in (3, 4)], df.schema)
    assert pair_scores(collapse(frames), "frame", "avgmax").first()["score"] == pytest.approx(-0.4)


def test_schedule_lengths():
    assert len(list(ThresholdSchedule().steps())) == 1440
    assert len(list(ThresholdSchedule(beta_floor="epsilon").steps())) == 1404


def test_options_that_must_not_change_the_result(keyed):
    plain = partition(agglomerate(keyed).collect())
    assert plain == partition(agglomerate(keyed, jump=False).collect())
    assert plain == partition(agglomerate(keyed, cache=False).collect())
    assert plain == partition(agglomerate(keyed.repartition(7).orderBy(F.rand(3))).collect())
    assert partition(propagate(keyed).collect()) == partition(propagate(keyed, jump=False).collect())


def test_invariants(keyed):
    n = keyed.count()
    merged = agglomerate(keyed)
    assert merged.count() == n and merged.select("instance_id").distinct().count() == n
    before, after = evaluate(keyed).first(), evaluate(merged).first()
    assert after["pu"] <= before["pu"] + 1e-9 and after["co"] >= before["co"] - 1e-9
    assert evaluate(singleton_assignment(keyed)).first()["pu"] == 100
    assert evaluate(single_cluster_assignment(keyed)).first()["co"] == 100
    log = merge_log(agglomerate_raw(keyed)).count()
    clusters = lambda df: df.select("verb", "cluster").distinct().count()
    assert clusters(keyed) - log == clusters(merged)


def test_methods_beat_the_baseline(spark, sf):
    inst = order_roles(spark, sf).cache()
    base = evaluate(syntactic_baseline(inst)).first()
    assert (round(base["pu"], 2), round(base["co"], 2)) == (82.81, 75.29)
    for found in (agglomerate(syntactic_key(inst)), propagate(syntactic_key(inst))):
        row = evaluate(found).first()
        assert row["pu"] > base["pu"] and row["f1"] > base["f1"]


def test_edges_of_the_input(spark, keyed):
    empty = keyed.limit(0)
    assert agglomerate(empty).count() == 0 and propagate(empty).count() == 0
    one = keyed.limit(1)
    assert agglomerate(one).count() == 1
    nulls = keyed.withColumn("head", F.lit(None).cast("string")).withColumn("gold", F.lit(None).cast("string"))
    assert agglomerate(nulls).select("cluster").distinct().count() == keyed.select("cluster").distinct().count()
    assert evaluate(nulls).first()["n"] == keyed.count()


@pytest.mark.parametrize("how, seeded", [("cosine", True), ("avgmax", False)])
def test_synchronous_route_equals_the_full_walk(spark, keyed, how, seeded):
    keyed = keyed.where("verb IN ('0', '1')")
    rows = [r.asDict() for r in keyed.collect()]
    names = {v: sorted({r["cluster"] for r in rows if r["verb"] == v}, key=lambda c, v=v: (-sum(r["cluster"] == c and r["verb"] == v for r in rows), c)) for v in "01"}
    pairs = [("0", names["0"][0], "X"), ("0", names["0"][3], "X"), ("1", names["1"][0], "A"), ("1", names["1"][1], "B")]
    seeds = spark.createDataFrame(pairs, "verb string, cluster string, label string") if seeded else None
    walk = ThresholdSchedule() if seeded else ThresholdSchedule(beta_step=0.1, gamma_decay=0.6)
    found = partition(propagate(keyed, similarity=how, seeds=seeds, schedule=walk, max_bytes=-1).collect())  # a bound of no bytes sends every verb to the DataFrame route
    for verb in "01":
        mine = [r for r in rows if r["verb"] == verb]
        want = ref.propagate_synchronous(mine, how, {c: x for v, c, x in pairs if v == verb} if seeded else None, [(beta, gamma) for *_, beta, gamma in walk.steps()])
        assert {r["instance_id"]: found[r["instance_id"]][1] for r in mine} == want


def test_engine_is_chosen_by_bytes(keyed):
    keyed, schedule = keyed.where("verb IN ('0', '1')"), ThresholdSchedule(beta_step=0.25, gamma_decay=0.4)
    sizes = {r["verb"]: r["bytes"] for r in estimated_bytes(collapse(keyed)).collect()}
    limit = min(sizes.values())
    both, kernel, frames = (partition(x.collect()) for x in (propagate(keyed, max_bytes=limit, schedule=schedule), propagate(keyed, engine="kernel", schedule=schedule), propagate(keyed, sweep="synchronous", schedule=schedule)))
    assert both == {k: (kernel if sizes[v] <= limit else frames)[k] for k, (v, _) in kernel.items()}


def test_synchronous_route_under_one_threshold_pair(keyed):
    vertices, edges = propagation_graph(collapse(keyed.where("verb = '0'")))
    walked = {(r["verb"], r["atom"]): r["label"] for r in synchronous_sweeps(vertices, edges, [(0.5, 0.3)] * 4, each=4).collect()}
    found = {(r["verb"], r["atom"]): r["label"] for r in propagate_synchronous(vertices, edges, ThresholdSchedule(fixed=(0.5, 0.3))).collect()}
    assert walked == found


def test_singleton_start_and_the_worked_example(spark):
    """One verb, three frames: the first head is object twice and subject once, the second is a phrase and a subject."""
    shape = "instance_id string, verb string, frame_id long, head string, pos string, voice string, side string, rel string, prep string, gold string"
    rows = [
        ("1a", "break", 1, "john", "NNP", "active", "left", "SBJ", "", "A0"), ("1b", "break", 1, "window", "NN", "active", "right", "OBJ", "", "A1"), ("1c", "break", 1, "rock", "NN", "active", "right", "ADV", "with", "A2"),
        ("2a", "break", 2, "rock", "NN", "active", "left", "SBJ", "", "A2"), ("2b", "break", 2, "window", "NN", "active", "right", "OBJ", "", "A1"), ("3a", "break", 3, "window", "NN", "active", "left", "SBJ", "", "A1"),
    ]
    inst = spark.createDataFrame(rows, shape)
    alone = partition(agglomerate(syntactic_key(inst, init="singleton")).collect())
    assert alone["1b"] == alone["2b"] == alone["3a"]  # one head, and no frame has two of them
    assert alone["1c"] == alone["2a"] and len({alone[k] for k in ("1a", "1b", "1c")}) == 3
    rival = spark.createDataFrame([*rows, ("3b", "break", 3, "window", "NN", "active", "right", "OBJ", "", "A1")], shape)
    apart = partition(agglomerate(syntactic_key(rival, init="singleton")).collect())
    assert apart["3a"] != apart["3b"]  # a frame that holds both keeps them apart
