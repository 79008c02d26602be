"""What the per-verb kernels work on: collapsed counts in one long table, and arrays made from them."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolegraph.graph.collapse import Collapsed

LAYERS = ("lex", "pos", "frame")
COLUMNS = ("verb", "kind", "cluster", "value", "n", "m")
#: Memory of one verb's state above which propagation gives way to the DataFrame route.
KERNEL_MAX_BYTES = 1 << 30
#: Cells (8 bytes each) of a dense block that scores are made from.
BLOCK = 1 << 22


def facts(collapsed: Collapsed, seeds: DataFrame | None = None) -> DataFrame:
    """One long table: kind size / lex / pos / frame / seed, with cluster, value, n, and m (frames of a signature)."""
    one = F.lit(1).cast("long")
    out = (
        collapsed.sizes.select("verb", F.lit("size").alias("kind"), "cluster", F.lit(None).cast("string").alias("value"), F.col("size").alias("n"), one.alias("m"))
        .unionByName(collapsed.hist.select("verb", F.col("layer").alias("kind"), "cluster", "value", "n", one.alias("m")))
        .unionByName(
            collapsed.signatures.where(F.size("signature") > 1)
            .select("verb", F.md5(F.to_json("signature")).alias("value"), F.col("frames").alias("m"), F.explode("signature").alias("s"))
            .select("verb", F.lit("frame").alias("kind"), F.col("s.cluster").alias("cluster"), "value", F.col("s.n").alias("n"), "m")
        )
    )
    if seeds is not None:
        out = out.unionByName(seeds.select("verb", F.lit("seed").alias("kind"), "cluster", F.col("label").alias("value"), one.alias("n"), one.alias("m")))
    return out


def estimated_bytes(collapsed: Collapsed) -> DataFrame:
    """Upper bound of the bytes a verb's kernel needs: a row of doubles a cluster over values and signatures, as if all occurred, and three square matrices."""
    clusters = collapsed.sizes.groupBy("verb").agg(F.count("*").alias("a"))
    values = collapsed.hist.groupBy("verb").agg(F.count_distinct("layer", "value").alias("v"))
    frames = collapsed.signatures.groupBy("verb").agg(F.count("*").alias("s"))
    return clusters.join(values, "verb", "left").join(frames, "verb", "left").select(
        "verb", (8 * F.col("a") * (F.coalesce("v", F.lit(0)) + F.coalesce("s", F.lit(0)) + 3 * F.col("a"))).alias("bytes")
    )


class State:
    """One verb's clusters in order of their names, with the counts that occur and no others.

    A layer holds one entry (cluster, value, count) for each pair that occurs, in order of value. Scores
    are made from blocks of values laid out densely, each of at most BLOCK cells, so memory follows the
    entries and the square of the clusters, not clusters times values.
    """

    def __init__(self, pdf: pd.DataFrame, similarity: str, layers: tuple[str, ...]):
        pdf = pdf.sort_values(["kind", "value", "cluster"])
        self.fill(*(pdf[c].to_numpy() for c in COLUMNS), similarity, layers)

    @classmethod
    def of_sorted(cls, verb, kind, cluster, value, n, m, similarity: str, layers: tuple[str, ...]) -> State:
        """From one verb's columns in order of kind, value and cluster."""
        made = cls.__new__(cls)
        made.fill(verb, kind, cluster, value, n, m, similarity, layers)
        return made

    def fill(self, verb, kind, cluster, value, n, m, similarity: str, layers: tuple[str, ...]) -> None:
        self.verb = verb[0]
        starts = np.flatnonzero(np.concatenate([[True], kind[1:] != kind[:-1]]))
        spans = {kind[a]: slice(a, b) for a, b in zip(starts, [*starts[1:], len(kind)], strict=True)}
        size = spans["size"]
        self.start(cluster[size].tolist(), n[size], similarity, layers)
        index = {c: i for i, c in enumerate(self.names)}
        for layer in LAYERS:
            span = spans.get(layer, slice(0, 0))
            who = np.array([index[c] for c in cluster[span]], int)
            fresh = value[span][1:] != value[span][:-1]
            at = np.cumsum(np.concatenate([[False], fresh])) if len(who) else np.zeros(0, int)
            self.hold(layer, who, at, n[span].astype(float), m[span].astype(float))
        seeds = spans.get("seed", slice(0, 0))
        self.seeds = {index[c]: v for c, v in zip(cluster[seeds], value[seeds], strict=True) if c in index}

    def start(self, names: list[str], sizes: np.ndarray, similarity: str, layers: tuple[str, ...]) -> None:
        self.names, self.sizes = names, sizes.astype(float)
        self.similarity, self.layers = similarity, layers
        self.who, self.at, self.n, self.weight, self.rest = {}, {}, {}, {}, {}
        self.seeds: dict[int, str] = {}
        self.evaluations = 0

    def hold(self, layer: str, who: np.ndarray, at: np.ndarray, count: np.ndarray, m: np.ndarray | None = None) -> None:
        """Entries of a layer in order of value; `at` numbers the values."""
        # A value of one cluster meets no other, now or after merges: it only counts in the norm.
        alone = np.bincount(at)[at] == 1 if len(who) else np.zeros(0, bool)
        self.rest[layer] = np.bincount(who[alone], count[alone] ** 2, len(self.names))
        who, at, count = who[~alone], at[~alone], count[~alone]
        fresh = np.concatenate([[True], at[1:] != at[:-1]])[: len(at)]
        at = (np.cumsum(fresh) - 1).astype(at.dtype)
        weight = np.ones(int(fresh.sum()))
        if m is not None:
            weight[at] = m[~alone]
        self.who[layer], self.at[layer], self.n[layer], self.weight[layer] = who, at, count, weight

    def row(self, layer: str, i: int) -> tuple[np.ndarray, np.ndarray]:
        """Values of a cluster, ascending, and their counts."""
        mine = self.who[layer] == i
        return self.at[layer][mine], self.n[layer][mine]

    def blocks(self, layer: str, rows: np.ndarray):
        """Counts of every cluster (rows) at the values that the clusters `rows` have, a block of values at a time, and the values' weights."""
        who, at, n = self.who[layer], self.at[layer], self.n[layer]
        asked = np.zeros(len(self.sizes), bool)
        asked[rows] = True
        mine = asked[who]
        self.evaluations += int(mine.sum())
        used = np.unique(at[mine])
        width = max(1, BLOCK // len(self.sizes))
        for k in range(0, len(used), width):
            block = used[k : k + width]
            part = slice(np.searchsorted(at, block[0]), np.searchsorted(at, block[-1], "right"))
            place = np.searchsorted(block, at[part])
            hit = block[place] == at[part]
            dense = np.zeros((len(self.sizes), len(block)))
            dense[who[part][hit], place[hit]] = n[part][hit]
            yield dense, self.weight[layer][block]

    def scores(self, layer: str, rows: np.ndarray) -> np.ndarray:
        """Scores of the clusters `rows` with every cluster, as a matrix."""
        n = len(self.sizes)
        if layer not in self.layers:
            return np.full((len(rows), n), 1.0 if layer == "pos" else 0.0)
        how = "avgmax" if layer == "frame" and self.similarity == "cosine" else self.similarity
        out = np.zeros((len(rows), n))
        single = how == "cosine" and len(rows) == 1
        if single:  # a merged cluster: dot products from the entries that occur; they are whole numbers, so their order is free
            at, mine = self.row(layer, rows[0])
            self.evaluations += len(at)
            counts = np.zeros(len(self.weight[layer]))
            counts[at] = mine
            out[0] = np.bincount(self.who[layer], self.n[layer] * counts[self.at[layer]], n)
        for c, w in () if single else self.blocks(layer, rows):
            a = c[rows]
            if how == "cosine":
                out += a @ c.T
            elif how == "avgmax":
                out += ((a * w) @ (c > 0).T) + (((a > 0) * w) @ c.T)
            elif how == "density":
                out += (a * w) @ c.T
            else:
                out += np.stack([2 * (np.minimum(x, c) * w).sum(1) for x in a])
        if how == "cosine":
            norms = np.sqrt(np.bincount(self.who[layer], self.n[layer] ** 2, n) + self.rest[layer])
            return np.minimum(out / np.maximum(1e-300, norms[rows][:, None] * norms[None, :]), 1.0)
        join = np.multiply if how == "density" else np.add
        out /= np.maximum(1.0, join(self.sizes[rows][:, None], self.sizes[None, :]))
        return -out if layer == "frame" else out

    def merge(self, keep: int, gone: int) -> None:
        self.sizes[keep] += self.sizes[gone]
        self.sizes[gone] = 0
        for layer in LAYERS:
            who, at, n = self.who[layer], self.at[layer], self.n[layer]
            mine, theirs = np.flatnonzero(who == keep), np.flatnonzero(who == gone)
            both = np.isin(at[theirs], at[mine])
            n[mine[np.searchsorted(at[mine], at[theirs[both]])]] += n[theirs[both]]
            who[theirs] = keep
            self.who[layer], self.at[layer], self.n[layer] = (np.delete(x, theirs[both]) for x in (who, at, n))
            self.rest[layer][keep] += self.rest[layer][gone]
            self.rest[layer][gone] = 0
