"""Agglomerative partitioning: clusters visited by size merge with the best larger partner, thresholds fall.

One kernel a verb works on collapsed counts. Scores are cached and only those of a merged cluster are
made anew; schedule steps at which no admissible pair passes every test cannot merge and are skipped.
Verbs with many clusters and no frames hold no square of them: see `rows`.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolegraph.graph.collapse import cells_of, collapse
from rolegraph.graph.combine import TOLERANCE
from rolegraph.partition.packed import PACKED, held_by_verb, pack, unpack
from rolegraph.partition.rows import merge_rows
from rolegraph.partition.state import COLUMNS, State, facts
from rolegraph.partition.thresholds import ThresholdSchedule

#: Clusters of a verb above which scores are made by rows.
SQUARE = 200
RESULT = "verb string, kind string, a string, b string, score double, step long, beta_steps long, gamma_level long, n long"


class Plan:
    """The schedule's steps, made once a task, and which of them some pair passes."""

    def __init__(self, schedule: ThresholdSchedule):
        self.steps = list(schedule.steps())
        self.beta = np.array([x[3] for x in self.steps])
        self.gammas, self.level = np.unique([x[4] for x in self.steps], return_inverse=True)

    @staticmethod
    @lru_cache(maxsize=4)
    def of(schedule: ThresholdSchedule) -> Plan:
        return Plan(schedule)

    def working(self, pos: np.ndarray, lex: np.ndarray) -> np.ndarray:
        """For each step whether a pair with these scores passes it: the best tag score of the pairs above gamma decides."""
        order = np.argsort(lex)
        best = np.append(np.maximum.accumulate(pos[order][::-1])[::-1], -np.inf)  # best[k]: of the k-th lexical score and those above it
        above = best[np.searchsorted(lex[order], self.gammas + TOLERANCE, "right")]
        return above[self.level] >= self.beta - TOLERANCE


def merge_state(s: State, schedule: ThresholdSchedule, size_rule: str, candidates: str, cache: bool, resort: str, jump: bool):
    """Final cluster of each initial one, the merges, and counts of work."""
    n = len(s.names)
    everyone = np.arange(n)
    score = {x: s.scores(x, everyone) for x in ("lex", "pos", "frame")}
    root, live = list(range(n)), np.ones(n, bool)
    log, passes, effective = [], 0, 0
    plan = Plan.of(schedule)

    def admissible() -> np.ndarray:
        """[i, j]: j may absorb i."""
        z = s.sizes
        if candidates == "all_pairs":
            ok = np.ones((n, n), bool)
        elif size_rule == "strict":
            ok = z[None, :] > z[:, None]
        else:
            ok = (z[None, :] > z[:, None]) | ((z[None, :] == z[:, None]) & (everyone[None, :] < everyone[:, None]))
        return ok & live[:, None] & live[None, :] & ~np.eye(n, dtype=bool)

    def readmit(j: int, i: int) -> None:
        """`partner` after j absorbed i: no other pair has changed."""
        partner[i], partner[:, i] = False, False
        if candidates != "all_pairs":
            z, later = s.sizes, everyone > j
            same = (z == z[j]) & (size_rule != "strict")
            partner[:, j] = ((z < z[j]) | (same & later)) & live
            partner[j] = ((z > z[j]) | (same & (everyone < j))) & live
            partner[j, j] = False

    partner, works = admissible(), None
    for step, level, b, beta, gamma in plan.steps:
        passes += 1
        if jump:
            if works is None:  # steps at which some pair passes; they change with merges alone
                able = partner & (score["lex"] > 0)
                able &= score["frame"] >= schedule.alpha - TOLERANCE
                works = plan.working(score["pos"][able], score["lex"][able])
                if not works.any():
                    passes = len(plan.steps)
                    break
            if not works[passes - 1]:
                continue
        effective, merges = effective + 1, len(log)
        order = sorted(np.flatnonzero(live), key=lambda i: (-s.sizes[i], i))
        todo = order[1:] if candidates != "all_pairs" else order
        while todo:
            i = todo.pop(0)
            if not live[i]:
                continue
            if not cache:
                score = {x: s.scores(x, everyone) for x in ("lex", "pos", "frame")}
            value = np.where(score["lex"][i] > gamma + TOLERANCE, score["lex"][i], 0.0)
            value[score["pos"][i] < beta - TOLERANCE] = -1
            value[score["frame"][i] < schedule.alpha - TOLERANCE] = -1
            value[~partner[i]] = -1
            if value.max() <= 0:
                continue
            j = min(np.flatnonzero(value == value.max()), key=lambda x: (-s.sizes[x], x))
            log.append((step, b, level, j, i, float(value[j])))
            s.merge(j, i)
            live[i] = False
            root[i] = j
            for x in score:
                row = s.scores(x, np.array([j]))[0]
                score[x][j], score[x][:, j] = row, row
            readmit(j, i)
            if resort == "merge":
                left = set(todo)
                todo = [x for x in sorted(np.flatnonzero(live), key=lambda q: (-s.sizes[q], q)) if x in left]
        if len(log) > merges:
            works = None
    final = []
    for i in range(n):
        while root[i] != i:
            i = root[i]
        final.append(i)
    return final, log, passes, effective


def merge_kernel(similarity, size_rule, schedule, candidates, cache, resort, jump, layers):
    by_rows = similarity == "cosine" and "lex" in layers and "frame" not in layers and schedule.fixed is None and (candidates, cache, resort, jump) == ("larger", True, "pass", True)

    def merged(s: State) -> list[tuple]:
        start = s.sizes.copy()
        if by_rows and len(s.names) > SQUARE:
            final, log, passes, effective = merge_rows(s, Plan.of(schedule), size_rule)
        else:
            final, log, passes, effective = merge_state(s, schedule, size_rule, candidates, cache, resort, jump)
        rows = [(s.verb, "map", s.names[i], s.names[j], None, None, None, None, int(start[i])) for i, j in enumerate(final)]
        rows += [(s.verb, "merge", s.names[j], s.names[i], v, step, b, level, None) for step, b, level, j, i, v in log]
        naive = int((start.sum() ** 2 - (start**2).sum()) / 2)
        for name, value in (("naive_evaluations", naive), ("evaluations", s.evaluations), ("steps", passes), ("effective_steps", effective), ("merges", len(log))):
            rows.append((s.verb, "cost", name, None, None, None, None, None, value))
        return rows

    def run(verb, kind, cluster, value, n, m) -> list[tuple]:
        if jump and (kind == "size").sum() == 1:  # most verbs of free text: one cluster, so nothing to score
            name, count = cluster[kind == "size"][0], int(n[kind == "size"][0])
            work = (("naive_evaluations", 0), ("evaluations", 0), ("steps", len(Plan.of(schedule).steps)), ("effective_steps", 0), ("merges", 0))
            return [(verb[0], "map", name, name, None, None, None, None, count), *[(verb[0], "cost", x, None, None, None, None, None, v) for x, v in work]]
        return merged(State.of_sorted(verb, kind, cluster, value, n, m, similarity, layers))

    def run_packed(verb: str, bodies: list[bytes]) -> list[tuple]:
        return merged(unpack(verb, bodies, similarity, layers))

    return run, run_packed


def result_batch(rows: list[tuple]) -> pa.RecordBatch:
    shape = pa.schema([(name, {"string": pa.string(), "long": pa.int64(), "double": pa.float64()}[kind]) for name, kind in (c.split() for c in RESULT.split(", "))])
    columns = zip(*rows, strict=True) if rows else [()] * len(shape)
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, shape, strict=True)], schema=shape)


def by_verb(kernel) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The kernel over batches in order of verb, kind, value and cluster: one verb at a time is held, and small ones cost no call each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []
        rows: list[tuple] = []
        for batch in batches:
            columns = [batch.column(c).to_numpy(zero_copy_only=False) for c in COLUMNS]
            verb = columns[0]
            if not len(verb):
                continue
            starts = [0, *(np.flatnonzero(verb[1:] != verb[:-1]) + 1).tolist(), len(verb)]
            for a, b in zip(starts, starts[1:], strict=False):
                if held and held[0][0][0] != verb[a]:
                    rows += kernel(*(np.concatenate(x) for x in zip(*held, strict=True)))
                    held = []
                    if len(rows) >= 10_000:
                        yield result_batch(rows)
                        rows = []
                held.append([x[a:b] for x in columns])
        if held:
            rows += kernel(*(np.concatenate(x) for x in zip(*held, strict=True)))
        yield result_batch(rows)

    return run


def frame(rows: list[tuple]) -> pd.DataFrame:
    """Rows of RESULT; whole numbers stay nullable integers."""
    names = [c.split()[0] for c in RESULT.split(", ")]
    out = pd.DataFrame(rows, columns=names)
    return out.astype({c: "Int64" for c in ("step", "beta_steps", "gamma_level", "n")} | {"score": float})


def agglomerate_raw(
    instances: DataFrame,
    similarity: str = "cosine",
    size_rule: str = "ordered",
    schedule: ThresholdSchedule | None = None,
    candidates: str = "larger",
    cache: bool = True,
    resort: str = "pass",
    jump: bool = True,
    layers: tuple[str, ...] = ("lex", "pos", "frame"),
    few_verbs: bool = False,
) -> DataFrame:
    """All rows of the kernels (kinds map, merge, cost) for instances that have a `cluster`.

    few_verbs: verbs are few and large, so their counts travel packed, and sizes and histograms are summed where they
    arrive; without the frame layer only.
    """
    if few_verbs and "frame" in layers:
        raise ValueError("few_verbs holds no frames")
    kernel, packed = merge_kernel(similarity, size_rule, schedule or ThresholdSchedule(), candidates, cache, resort, jump, tuple(layers))
    if few_verbs:
        tasks = int(instances.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        counts = cells_of(instances).mapInArrow(pack, PACKED)
        return counts.repartition(tasks, "verb").sortWithinPartitions("verb").mapInArrow(held_by_verb(packed, result_batch), RESULT)
    table = facts(collapse(instances)).select(*COLUMNS)
    tasks = int(table.sparkSession.conf.get("spark.sql.shuffle.partitions"))  # a fixed number: verbs cost more than their bytes tell
    return table.repartition(tasks, "verb").sortWithinPartitions("verb", "kind", "value", "cluster").mapInArrow(by_verb(kernel), RESULT)


def agglomerate(instances: DataFrame, **options) -> DataFrame:
    """Assignment: instance_id, verb, cluster."""
    return assigned(instances, agglomerate_raw(instances, **options), options.get("few_verbs", False))


def assigned(instances: DataFrame, raw: DataFrame, hashed: bool = False) -> DataFrame:
    """The map initial -> final cluster brought to the instances; its rows are as few as the initial clusters.

    hashed: the map is held by tasks that the instances stream past, so that these are never sorted.
    """
    to = raw.where("kind = 'map'").select("verb", F.col("a").alias("cluster"), F.col("b").alias("final"))
    to = to.hint("shuffle_hash") if hashed else to
    return instances.join(to, ["verb", "cluster"]).drop("cluster").withColumnRenamed("final", "cluster")


def merge_log(raw: DataFrame) -> DataFrame:
    return raw.where("kind = 'merge'").select("verb", "step", "beta_steps", "gamma_level", F.col("a").alias("kept"), F.col("b").alias("absorbed"), "score")


def cost_report(raw: DataFrame, method: str) -> DataFrame:
    """One row a verb: score evaluations (pair by pair, and collapsed), steps, effective steps, merges or label changes."""
    cost = raw.where("kind = 'cost'")
    pick = lambda name: F.coalesce(F.max(F.when(F.col("a") == name, F.col("n"))), F.lit(0).cast("long")).alias(name)
    return cost.groupBy("verb").agg(F.lit(method).alias("method"), *[pick(x) for x in ("naive_evaluations", "evaluations", "steps", "effective_steps", "merges", "label_changes")])
