"""Cases of the third round's findings."""

import re

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from rolegraph.graph.collapse import cells_of
from rolegraph.partition import agglomerate as method
from rolegraph.partition import packed, rows
from rolegraph.partition.agglomerate import Plan, agglomerate_raw, merge_state
from rolegraph.partition.rows import merge_rows
from rolegraph.partition.state import State
from rolegraph.partition.thresholds import ThresholdSchedule
from rolegraph.workloads.catalogue import language_discovery, language_instances, queries


def random_state(seed, n, layers):
    """Clusters of several kinds with ties in size, exact copies, values of one cluster and clusters without values."""
    r = np.random.default_rng(seed)
    kind = r.integers(0, 4, n)
    counts = {layer: r.poisson(np.where(np.arange(width)[None] % 4 == kind[:, None], 1.5, 0.05) / (1 + np.arange(width) / 8)) for layer, width in (("lex", 200), ("pos", 30))}
    for c in counts.values():
        c[n // 2 : n // 2 + n // 10] = c[: n // 10]
        c[r.integers(0, n, 3)] = 0
    state = State.__new__(State)
    state.verb = "v"
    state.start([f"{i:04d}" for i in range(n)], r.integers(1, 1 + n // 3, n), "cosine", layers)
    for layer, c in counts.items():
        at, who = np.nonzero(c.T)
        state.hold(layer, who, at, c.T[at, who].astype(float))
    state.hold("frame", np.zeros(0, int), np.zeros(0, int), np.zeros(0))
    return state


@pytest.mark.parametrize(("share", "single"), ((0.07, 4096.0), (0.07, 6.0), (0.9, 4096.0)))
def test_rows_merge_as_squares_do(monkeypatch, share, single):
    """Lists alone and a dense part, batches and folds of any size: the merges, their order and their scores are the same."""
    monkeypatch.setattr(rows, "DENSE_SHARE", share)
    monkeypatch.setattr(rows, "SINGLE", single)
    monkeypatch.setattr(rows, "FOLD", 500)
    monkeypatch.setattr(rows, "BATCH", 7)
    monkeypatch.setattr(rows, "ROW_BYTES", 0)
    plan = Plan.of(ThresholdSchedule())
    for seed in range(4):
        for rule in ("ordered", "strict"):
            for layers in (("lex", "pos"), ("lex",)):
                mine, whole = random_state(seed, 90, layers), random_state(seed, 90, layers)
                found, want = merge_rows(mine, plan, rule), merge_state(whole, ThresholdSchedule(), rule, "larger", True, "pass", True)
                assert found == want and len(want[1]) > 20


def test_rows_hold_no_square(monkeypatch):
    """A verb of 3,000 clusters: no array has their square, as it had before."""
    state = random_state(1, 3000, ("lex", "pos"))
    seen, real = [], rows.Words.rows
    monkeypatch.setattr(rows.Words, "rows", lambda self, members, upto: seen.append(len(members) * upto) or real(self, members, upto))
    merge_rows(state, Plan.of(ThresholdSchedule()), "ordered")
    assert seen and max(seen) <= rows.BATCH * 3000 < 3000**2


def test_packed_counts_are_the_rows(spark, sf):
    """Every row of the kernels is the same whether counts travel packed or row by row; heads and tags may be null."""
    inst = language_instances(spark, sf).where("cast(cluster AS int) % 3 = 0")
    inst = inst.withColumn("head", F.when(F.length("head") != 3, F.col("head"))).withColumn("pos", F.when(F.length("head") != 4, F.col("pos")))
    ask = lambda **o: sorted(map(str, agglomerate_raw(inst, layers=("lex", "pos"), **o).where("kind <> 'cost' OR a IN ('naive_evaluations', 'steps', 'effective_steps', 'merges')").collect()))
    assert ask(few_verbs=True) == ask()
    with pytest.raises(ValueError):
        agglomerate_raw(inst, few_verbs=True)


def test_bodies_hold_every_cell(spark, sf, monkeypatch):
    monkeypatch.setattr(packed, "ROWS", 3000)
    cells = cells_of(language_instances(spark, sf))
    bodies = [b for x in packed.pack(iter(cells.toArrow().to_batches(1000))) for b in x.to_pylist()]
    batches = [(b["verb"], pa.ipc.open_stream(b["body"]).read_next_batch()) for b in bodies]
    assert len(bodies) > 20 and max(b.num_rows for _, b in batches) <= 4000
    found = sorted((v, *r.values()) for v, b in batches for r in b.to_pylist())
    assert found == sorted((r["verb"], r["cluster"], r["head"], r["pos"], r["n"]) for r in cells.collect())


def test_language_discovery_deals_no_tokens(spark, sf):
    """Texts and packed counts are shuffled and sorted, tokens and their counts are not."""
    plan = language_discovery(spark, sf)._jdf.queryExecution().executedPlan().toString()
    parts = re.split(r"\n(?=[^\n]*(?:Exchange|- Sort \[|Scan parquet))", plan)  # each begins with what moves or sorts the rows made below
    made = [x for x in parts if "Generate" in x]
    assert len(made) >= 2
    for x in made:
        first = x.split("\n")[0]
        assert "Sort" not in first and "head#" not in first and ("MapInArrow pack" in x or "partial_count(1)" in x), x


def test_language_discovery_is_unchanged(spark, sf, monkeypatch):
    """The same scores as from squares, by rows for every verb."""
    monkeypatch.setattr(method, "SQUARE", 0)
    found = queries()["language_discovery"](spark, sf).collect()
    monkeypatch.setattr(method, "SQUARE", 1 << 30)
    assert found == queries()["language_discovery"](spark, sf).collect() and found[0]["n"] > 0
