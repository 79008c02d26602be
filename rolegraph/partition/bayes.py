"""Bayesian clustering of syntactic keys: Chinese-restaurant prior, Dirichlet-multinomial heads, greedy MAP.

Factored: every verb alone. Coupled: the prior of joining two keys is re-estimated from the share of
verbs that joined them, over a few rounds; a verb's task gets the shares of its own pairs of keys by a join.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolegraph.graph.collapse import collapse
from rolegraph.partition.agglomerate import RESULT, assigned, frame
from rolegraph.partition.propagate import cut
from rolegraph.partition.state import State, facts


def _lgamma(x: np.ndarray) -> np.ndarray:
    """log gamma by Stirling's series after a shift of eight; exact to about 1e-10."""
    x = np.asarray(x, float)
    shift = sum(np.log(x + k) for k in range(8))
    y = x + 8
    return (y - 0.5) * np.log(y) - y + 0.9189385332046727 + 1 / (12 * y) - 1 / (360 * y**3) + 1 / (1260 * y**5) - shift


def _sum(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Values, ascending, and counts of two rows together."""
    values, place = np.unique(np.concatenate([a[0], b[0]]), return_inverse=True)
    return values, np.bincount(place, np.concatenate([a[1], b[1]]), len(values))


def map_clusters(s: State, alpha: float, beta: float, penalty: float, overlap: float, affinity: dict[tuple[str, str], float]) -> list[int]:
    n, width, mult = len(s.names), max(1, len(s.weight["lex"])), s.weight["frame"]
    heads, frames = ({i: s.row(layer, i) for i in range(n)} for layer in ("lex", "frame"))
    blocks = {i: [i] for i in range(n)}

    def likelihood(counts: np.ndarray) -> float:
        return float(_lgamma(np.array(width * beta)) - _lgamma(np.array(counts.sum() + width * beta)) + (_lgamma(counts + beta) - _lgamma(np.array(beta))).sum())

    own = {i: likelihood(heads[i][1]) for i in range(n)}
    gains: dict[tuple[int, int], float] = {}

    def gain(i: int, j: int) -> float:
        joined = likelihood(_sum(heads[i], heads[j])[1]) - own[i] - own[j]
        prior = float(_lgamma(np.array(len(blocks[i]) + len(blocks[j]))) - _lgamma(np.array(len(blocks[i]))) - _lgamma(np.array(len(blocks[j])))) - np.log(alpha)
        both, x, y = np.intersect1d(frames[i][0], frames[j][0], assume_unique=True, return_indices=True)
        shared = ((frames[i][1][x] + frames[j][1][y]) * mult[both]).sum() / max(1.0, s.sizes[i] + s.sizes[j])
        linked = sum(affinity.get((s.names[a], s.names[b]), 0.0) + affinity.get((s.names[b], s.names[a]), 0.0) for a in blocks[i] for b in blocks[j])
        return joined + prior - (penalty if shared > overlap else 0.0) + linked

    while len(blocks) > 1:
        for i in blocks:
            for j in blocks:
                if i < j and (i, j) not in gains:
                    gains[i, j] = gain(i, j)
        (i, j), best = max(gains.items(), key=lambda x: (x[1], (-x[0][0], -x[0][1])))
        if best <= 0:
            break
        heads[i], frames[i] = _sum(heads[i], heads.pop(j)), _sum(frames[i], frames.pop(j))
        s.sizes[i] += s.sizes[j]
        blocks[i] += blocks.pop(j)
        own[i] = likelihood(heads[i][1])
        gains = {k: v for k, v in gains.items() if i not in k and j not in k}
    final = [0] * n
    for i, members in blocks.items():
        for k in members:
            final[k] = i
    return final


def bayes_cluster(instances: DataFrame, coupled: bool = False, alpha: float = 1.0, beta: float = 0.1, penalty: float = 1e3, overlap: float = 0.05, rounds: int = 3, strength: float = 2.0) -> DataFrame:
    """Assignment for instances that have a `cluster` (their key)."""
    table = facts(collapse(instances))
    table = cut(table) if coupled else table

    def clusters(pdf: pd.DataFrame, affinity: dict[tuple[str, str], float]) -> pd.DataFrame:
        s = State(pdf, "cosine", ("lex", "pos", "frame"))
        final = map_clusters(s, alpha, beta, penalty, overlap, affinity)
        return frame([(s.verb, "map", s.names[i], s.names[j], None, None, None, None, None) for i, j in enumerate(final)])

    def linked(pdf: pd.DataFrame, share: pd.DataFrame) -> pd.DataFrame:
        return clusters(pdf, dict(zip(zip(share["x"], share["y"], strict=True), strength * np.log(share["p"] / (1 - share["p"])), strict=True)))

    if not coupled:
        return assigned(instances, table.groupBy("verb").applyInPandas(lambda pdf: clusters(pdf, {}), RESULT))
    raw = cut(table.groupBy("verb").applyInPandas(lambda pdf: clusters(pdf, {}), RESULT))
    for _ in range(rounds):
        a = raw.select("verb", F.col("a").alias("x"), "b")
        b = raw.select("verb", F.col("a").alias("y"), F.col("b").alias("b2"))
        pairs = a.join(b, "verb").where("x < y")
        share = pairs.groupBy("x", "y").agg(F.sum((F.col("b") == F.col("b2")).cast("double")).alias("both"), F.count("*").alias("n"))
        share = share.where("n > 1").select("x", "y", ((F.col("both") + 0.5) / (F.col("n") + 1.0)).alias("p"))
        share = pairs.select("verb", "x", "y").join(share, ["x", "y"])
        raw = cut(table.groupBy("verb").cogroup(share.groupBy("verb")).applyInPandas(linked, RESULT))
    return assigned(instances, raw)
