"""Multi-layer label propagation over the collapsed graph, one vertex for each initial cluster.

Sequential sweeps visit vertices by falling size and change labels in place, in a kernel for each verb.
The synchronous route does a sweep as DataFrame joins, and is taken for verbs whose state is too large for
a task. Both walk the whole schedule and skip steps at which no label can change.
"""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from rolegraph.graph.collapse import Collapsed, collapse
from rolegraph.graph.combine import TOLERANCE, combine_layers
from rolegraph.graph.similarity import pair_scores
from rolegraph.partition.agglomerate import RESULT, assigned, frame
from rolegraph.partition.state import KERNEL_MAX_BYTES, State, estimated_bytes, facts
from rolegraph.partition.thresholds import ThresholdSchedule

_local: list[str] = []


def propagation_graph(collapsed: Collapsed, similarity: str = "cosine", layers=("lex", "pos", "frame")) -> tuple[DataFrame, DataFrame]:
    """Vertices (verb, atom, size) and edges (verb, layer, a, b, w), both directions, without zero weights."""
    vertices = collapsed.sizes.select("verb", F.col("cluster").alias("atom"), "size")
    edges = None
    for layer in layers:
        one = pair_scores(collapsed, layer, similarity).where("score <> 0")
        both = one.select("verb", "layer", F.col("k").alias("a"), F.col("l").alias("b"), F.col("score").alias("w")).unionByName(
            one.select("verb", "layer", F.col("l").alias("a"), F.col("k").alias("b"), F.col("score").alias("w"))
        )
        edges = both if edges is None else edges.unionByName(both)
    return vertices, edges


def label_scores(vertices: DataFrame, edges: DataFrame, labels: DataFrame, size_rule: str = "strict") -> DataFrame:
    """verb, a, label, layer, score: edge weights summed over larger neighbours that hold the label."""
    va = vertices.select("verb", F.col("atom").alias("a"), F.col("size").alias("sa"))
    vb = vertices.select("verb", F.col("atom").alias("b"), F.col("size").alias("sb"))
    larger = F.col("sb") > F.col("sa")
    if size_rule == "ordered":
        larger = larger | ((F.col("sb") == F.col("sa")) & (F.col("b") < F.col("a")))
    held = labels.select("verb", F.col("atom").alias("b"), "label")
    return edges.join(va, ["verb", "a"]).join(vb, ["verb", "b"]).where(larger).join(held, ["verb", "b"]).groupBy("verb", "a", "label", "layer").agg(F.sum("w").alias("score"))


def combined_label_scores(scores: DataFrame, alpha: float, beta: float, gamma: float, layers=("lex", "pos", "frame")) -> DataFrame:
    """verb, a, label, combined: the decision list over the sums of each layer."""
    wide = scores.groupBy("verb", "a", "label").agg(
        *[F.coalesce(F.sum(F.when(F.col("layer") == x, F.col("score"))), F.lit(0.0)).alias(x) for x in ("lex", "pos", "frame")]
    )
    if "pos" not in layers:
        wide = wide.withColumn("pos", F.lit(1.0))
    return combine_layers(wide, alpha, beta, gamma)


def synchronous_sweeps(vertices: DataFrame, edges: DataFrame, steps, size_rule: str = "strict", alpha: float = -0.05, each: int = 2, labels: DataFrame | None = None) -> DataFrame:
    """Labels (verb, atom, label) after one synchronous sweep at each (beta, gamma) of `steps`.

    Labels given to start from hold for ever where their column `fixed` is true. The lineage is cut every
    `each` sweeps by a table written below spark.checkpoint.dir.
    """
    labels = start_labels(vertices) if labels is None else labels
    for n, (beta, gamma) in enumerate(steps, 1):
        scored = combined_label_scores(label_scores(vertices, edges, labels, size_rule), alpha, beta, gamma).where("combined > 0")
        top = W.partitionBy("verb", "a").orderBy(F.round("combined", 9).desc(), "label")
        best = scored.withColumn("r", F.row_number().over(top)).where("r = 1").select("verb", F.col("a").alias("atom"), F.col("label").alias("new"))
        labels = labels.join(best, ["verb", "atom"], "left").select("verb", "atom", F.when(F.col("fixed"), F.col("label")).otherwise(F.coalesce("new", "label")).alias("label"), "fixed")
        if n % each == 0:
            labels = cut(labels)
    return labels.select("verb", "atom", "label")


def start_labels(vertices: DataFrame, seeds: DataFrame | None = None) -> DataFrame:
    """verb, atom, label, fixed: every vertex its own label; seeds (verb, cluster, label) share the least vertex of their label."""
    own = vertices.select("verb", "atom", F.col("atom").alias("label"), F.lit(False).alias("fixed"))
    if seeds is None:
        return own
    held = seeds.select("verb", F.col("cluster").alias("atom"), F.col("label").alias("said")).join(vertices.select("verb", "atom"), ["verb", "atom"])
    first = held.withColumn("first", F.min("atom").over(W.partitionBy("verb", "said"))).select("verb", "atom", "first")
    return own.join(first, ["verb", "atom"], "left").select("verb", "atom", F.coalesce("first", "label").alias("label"), F.col("first").isNotNull().alias("fixed"))


def propagate_synchronous(
    vertices: DataFrame, edges: DataFrame, schedule: ThresholdSchedule | None = None, size_rule: str = "strict", layers: tuple[str, ...] = ("lex", "pos", "frame"), seeds: DataFrame | None = None
) -> DataFrame:
    """Labels (verb, atom, label) after a synchronous sweep at every step of the schedule.

    Each verb has its own clock. A label wins a vertex for the betas between its own tag score and the best
    one of the labels with a better word score, and for the gammas below its word score; from these ranges
    follows, for each verb, the next step at which a vertex changes. All verbs move to theirs in one round,
    so there are as many rounds as the busiest verb has steps with a change.
    """
    schedule = schedule or ThresholdSchedule()
    step, top, low, gammas = schedule.beta_step, schedule.beta_steps[0], schedule.beta_steps[-1] - 1, schedule.gammas
    per_level, total = top - low, (top - low) * len(gammas)
    # at: the first step of the verb that is not yet done; null once none of its vertices changes any more.
    labels = cut(start_labels(vertices, seeds).withColumn("at", F.lit(0).cast("long")))
    long = lambda x: F.lit(x).cast("long")
    while True:
        mine = labels.where("at IS NOT NULL").select("verb", F.col("atom").alias("a"), F.col("label").alias("own"), "fixed", "at")
        wide = label_scores(vertices, edges, labels.where("at IS NOT NULL"), size_rule).groupBy("verb", "a", "label").agg(*[F.coalesce(F.sum(F.when(F.col("layer") == x, F.col("score"))), F.lit(0.0)).alias(x) for x in ("lex", "pos", "frame")])
        wide = wide if "pos" in layers else wide.withColumn("pos", F.lit(1.0))
        able = wide.where((F.col("frame") >= schedule.alpha - TOLERANCE) & (F.col("lex") > 0)).withColumn("rank", F.round("lex", 9))
        better = W.partitionBy("verb", "a").orderBy(F.col("rank").desc(), "label").rowsBetween(W.unboundedPreceding, -1)
        able = able.withColumn("above", F.coalesce(F.max("pos").over(better), F.lit(-1.0)))
        able = able.join(mine, ["verb", "a"]).where(~F.col("fixed"))
        if schedule.fixed:
            beta, gamma = schedule.fixed
            wins = (F.col("pos") >= beta - TOLERANCE) & (F.col("above") < beta - TOLERANCE) & (F.col("lex") > gamma + TOLERANCE)
            when = F.when(wins & (F.col("at") < total), F.col("at"))
        else:
            grid = lambda c: F.floor((F.col(c) + TOLERANCE) / step).cast("long")
            high, under = F.least(grid("pos"), long(top)), F.greatest(grid("above"), long(low))
            level = F.size(F.filter(F.array(*[F.lit(g + TOLERANCE) for g in gammas]), lambda g: g >= F.col("lex"))).cast("long")
            now, b_now = F.floor(F.col("at") / per_level).cast("long"), top - F.col("at") % per_level
            here = F.least(high, b_now)
            when = F.when(level > now, level * per_level + top - high).when(here > under, now * per_level + top - here).otherwise((now + 1) * per_level + top - high)
            when = F.when((high > under) & (when < total), when)
        able = cut(able.withColumn("when", when))
        due = able.withColumn("next", F.min(F.when(F.col("label") != F.col("own"), F.col("when"))).over(W.partitionBy("verb"))).where("next IS NOT NULL")
        if not schedule.fixed:
            beta = (top - F.col("next") % per_level) * step
            gamma = F.element_at(F.array(*[F.lit(g) for g in gammas]), (F.floor(F.col("next") / per_level) + 1).cast("int"))
            wins = (F.col("pos") >= beta - TOLERANCE) & (F.col("lex") > gamma + TOLERANCE)
        first = W.partitionBy("verb", "a").orderBy(F.col("rank").desc(), "label")
        best = due.where(wins).withColumn("r", F.row_number().over(first)).where("r = 1").select("verb", F.col("a").alias("atom"), F.col("label").alias("new"), (F.col("next") + 1).alias("then"))
        moved = labels.join(best, ["verb", "atom"], "left")
        labels = cut(moved.select("verb", "atom", F.coalesce("new", "label").alias("label"), "fixed", F.max("then").over(W.partitionBy("verb")).alias("at")))
        if labels.where("at IS NOT NULL").isEmpty():
            return labels.select("verb", "atom", "label")


def cut(df: DataFrame) -> DataFrame:
    """Writes df below spark.checkpoint.dir and reads it back: lineage ends there, and df is computed once.

    Where no such folder is set, a local one serves a local master; elsewhere it is an error.
    """
    spark = df.sparkSession
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        master = spark.sparkContext.master
        if master != "local" and not master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        if not _local:
            _local.append("file://" + tempfile.mkdtemp(prefix="rolegraph-"))
        folder = _local[0]
    path = f"{folder.rstrip('/')}/rolegraph-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def sweep_state(s: State, schedule: ThresholdSchedule, size_rule: str, jump: bool):
    """Final label of every vertex and counts of work."""
    n = len(s.names)
    at = np.arange(n)
    w = {x: s.scores(x, at) if x in s.layers else np.zeros((n, n)) for x in ("lex", "pos", "frame")}
    for m in w.values():
        np.fill_diagonal(m, 0)
    z = s.sizes
    larger = z[None, :] > z[:, None]
    if size_rule == "ordered":
        larger |= (z[None, :] == z[:, None]) & (at[None, :] < at[:, None])
    larger &= (w["lex"] != 0) | (w["pos"] != 0) | (w["frame"] != 0)
    voice = {x: np.where(larger, m, 0.0) for x, m in w.items()}
    label = at.copy()
    first: dict[str, int] = {}
    for i in sorted(s.seeds):
        label[i] = first.setdefault(s.seeds[i], i)
    free = np.array([i not in s.seeds for i in range(n)], bool)
    order = [i for i in sorted(range(n), key=lambda i: (-z[i], i)) if free[i]]
    use_pos = "pos" in s.layers

    held = np.zeros((n, n))
    held[at, label] = 1
    sums = {x: m @ held for x, m in voice.items()}  # kept up to date, as a step changes few labels
    heard = larger.astype(float) @ held

    def decide(rows: np.ndarray, beta: float, gamma: float) -> np.ndarray:
        """The label each row would adopt: its own where nothing is positive."""
        lex = sums["lex"][rows]
        value = np.where(lex > gamma + TOLERANCE, lex, 0.0)
        if use_pos:
            value[sums["pos"][rows] < beta - TOLERANCE] = -1
        value[sums["frame"][rows] < schedule.alpha - TOLERANCE] = -1
        value[heard[rows] == 0] = -1
        best = value.argmax(axis=1)
        return np.where(value[np.arange(len(rows)), best] > 0, best, label[rows])

    def relabel(i: int, new: int) -> None:
        old, label[i] = label[i], new
        held[i, old], held[i, new] = 0, 1
        for x, m in voice.items():  # the two columns anew, so that no rounding piles up
            sums[x][:, [old, new]] = m @ held[:, [old, new]]
        heard[:, [old, new]] = larger.astype(float) @ held[:, [old, new]]

    steps = effective = changes = 0
    for _, _, _, beta, gamma in schedule.steps():
        steps += 1
        if jump and (decide(at[free], beta, gamma) == label[free]).all():
            continue
        effective += 1
        for i in order:
            new = decide(np.array([i]), beta, gamma)[0]
            if new != label[i]:
                relabel(i, new)
                changes += 1
    return label, steps, effective, changes


def sweep_kernel(similarity, size_rule, schedule, layers, jump):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        s = State(pdf, similarity, layers)
        start = s.sizes.copy()
        label, steps, effective, changes = sweep_state(s, schedule, size_rule, jump)
        rows = [(s.verb, "map", s.names[i], s.names[j], None, None, None, None, int(start[i])) for i, j in enumerate(label)]
        naive = int((start.sum() ** 2 - (start**2).sum()) / 2)
        for name, value in (("naive_evaluations", naive), ("evaluations", s.evaluations), ("steps", steps), ("effective_steps", effective), ("label_changes", changes)):
            rows.append((s.verb, "cost", name, None, None, None, None, None, value))
        return frame(rows)

    return run


def propagate_raw(
    instances: DataFrame,
    similarity: str = "cosine",
    size_rule: str = "strict",
    schedule: ThresholdSchedule | None = None,
    layers: tuple[str, ...] = ("lex", "pos", "frame"),
    seeds: DataFrame | None = None,
    jump: bool = True,
) -> DataFrame:
    kernel = sweep_kernel(similarity, size_rule, schedule or ThresholdSchedule(), tuple(layers), jump)
    return facts(collapse(instances), seeds).groupBy("verb").applyInPandas(kernel, RESULT)


def propagate(instances: DataFrame, sweep: str = "sequential", engine: str = "auto", max_bytes: int = KERNEL_MAX_BYTES, **options) -> DataFrame:
    """Assignment: instance_id, verb, cluster.

    sweep: sequential, or synchronous for the DataFrame route. engine: auto takes that route for verbs
    whose kernel would need more than max_bytes, kernel never does.
    """
    if sweep == "synchronous":
        return _by_frames(instances, **options)
    if engine == "auto":
        large = cut(estimated_bytes(collapse(instances)).where(F.col("bytes") > max_bytes).select("verb"))
        if not large.isEmpty():
            small = assigned(instances.join(large, "verb", "left_anti"), propagate_raw(instances.join(large, "verb", "left_anti"), **options))
            return small.unionByName(_by_frames(instances.join(large, "verb", "left_semi"), **options))
    return assigned(instances, propagate_raw(instances, **options))


def _by_frames(instances: DataFrame, similarity: str = "cosine", size_rule: str = "strict", schedule: ThresholdSchedule | None = None, layers: tuple[str, ...] = ("lex", "pos", "frame"), seeds: DataFrame | None = None, jump: bool = True) -> DataFrame:
    vertices, edges = (cut(x) for x in propagation_graph(collapse(instances), similarity, layers))
    labels = propagate_synchronous(vertices, edges, schedule, size_rule, tuple(layers), seeds)
    return instances.join(labels.withColumnRenamed("atom", "cluster"), ["verb", "cluster"]).drop("cluster").withColumnRenamed("label", "cluster")
