"""Single-layer graph with a hand-weighted instance similarity, split by greedy majority labels.

Instances with the same head, tag and key share a vertex; its weight counts them, and the frame
term is the mean over instance pairs, so no instance pairs are made.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WEIGHTS = {"lex": 0.4, "pos": 0.1, "syn": 0.5, "frame": 0.5}


def single_layer(instances: DataFrame, weights: dict[str, float] | None = None, threshold: float = 0.3, max_iter: int = 20, seed: int = 42) -> DataFrame:
    """Assignment for instances that have a `cluster` (their key, a feature here): adds the new `cluster`."""
    w = WEIGHTS | (weights or {})
    vertex = F.xxhash64("head", "pos", "cluster").cast("string")
    keyed = instances.withColumn("__v", vertex)
    counts = keyed.groupBy("verb", "__v").agg(F.first("head").alias("head"), F.first("pos").alias("pos"), F.first("cluster").alias("key"), F.count("*").alias("n"))
    per_frame = keyed.where("frame_id IS NOT NULL").groupBy("verb", "frame_id", "__v").agg(F.count("*").alias("n"))
    signed = per_frame.groupBy("verb", "frame_id").agg(F.array_sort(F.collect_list(F.struct(F.col("__v").alias("v"), "n"))).alias("s"))
    meets = signed.where(F.size("s") > 1).select(
        "verb", F.inline(F.flatten(F.transform("s", lambda x: F.transform(F.filter("s", lambda y: y["v"] > x["v"]), lambda y: F.struct(x["v"].alias("a"), y["v"].alias("b"), (x["n"] * y["n"]).alias("m"))))))
    ).groupBy("verb", "a", "b").agg(F.sum("m").alias("m"))
    nodes = counts.select("verb", F.col("__v").alias("a"), F.lit(None).cast("string").alias("b"), F.col("n").alias("m"), "head", "pos", "key")
    edges = meets.select("verb", "a", "b", "m", *[F.lit(None).cast("string").alias(c) for c in ("head", "pos", "key")])

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        v = pdf[pdf["b"].isna()].sort_values("a")
        ids, n = v["a"].to_numpy(), v["m"].to_numpy(float)
        same = lambda c: (x := pd.factorize(v[c])[0])[:, None] == x[None, :]
        weight = sum(w[f] * (same(c) & (pd.factorize(v[c])[0] >= 0)[:, None]) for f, c in (("lex", "head"), ("pos", "pos"), ("syn", "key")))
        at = {x: i for i, x in enumerate(ids.tolist())}
        e = pdf[pdf["b"].notna()]
        i, j = e["a"].map(at).to_numpy(int), e["b"].map(at).to_numpy(int)
        mean = w["frame"] * e["m"].to_numpy(float) / (n[i] * n[j])
        weight[i, j] -= mean
        weight[j, i] -= mean
        np.fill_diagonal(weight, 0)
        weight = np.where(weight > threshold, weight, 0) * n[None, :]
        label = np.arange(len(ids))
        order = np.random.Generator(np.random.PCG64(seed)).permutation(len(ids))
        for _ in range(max_iter):
            changed = False
            for k in order:
                near = np.flatnonzero(weight[k])
                if len(near):
                    total = np.bincount(label[near], weight[k][near])
                    best = int(total.argmax())
                    if total[best] > 0 and best != label[k]:
                        label[k], changed = best, True
            if not changed:
                break
        return pd.DataFrame({"verb": v["verb"].to_numpy(), "__v": ids, "label": [f"c{x}" for x in label]})

    labels = nodes.unionByName(edges).groupBy("verb").applyInPandas(run, "verb string, __v string, label string")
    return keyed.drop("cluster").join(labels, ["verb", "__v"]).drop("__v").withColumnRenamed("label", "cluster")


def majority_labels(x: np.ndarray, order: np.ndarray, threshold: float, max_iter: int, cells: int = 1 << 23) -> np.ndarray:
    """Labels of unit vectors after greedy passes in the given order; a block of weights has about `cells` numbers."""
    label, asked = np.arange(len(x)), np.ones(len(x), bool)
    width = max(1, cells // max(1, len(x)))
    for _ in range(max_iter):
        before, at = label.copy(), 0
        while at < len(order):
            waiting = at + np.flatnonzero(asked[order[at:]])[:width]  # what is asked now; a change below may ask for one between them
            if not len(waiting):
                break
            block, end = order[waiting], waiting[-1] + 1
            rows = dict(zip(block.tolist(), x[block] @ x.T, strict=True))
            while at < end:
                k = int(order[at])
                at += 1
                if not asked[k]:
                    continue
                asked[k] = False
                weight = rows[k] if k in rows else x @ x[k]
                weight[k] = 0
                near = np.flatnonzero((weight > threshold) & (weight != 0))
                if len(near):
                    best = np.bincount(label[near], weight[near]).argmax()
                    if best != label[k]:
                        label[k] = best
                        asked[near] = True
        if (before == label).all():
            break
    return label


def vector_layer(vectors: DataFrame, id_col: str, vector_col: str, threshold: float = 0.3, max_iter: int = 20, seed: int = 42) -> DataFrame:
    """The same algorithm on one group of dense vectors with cosine edges: id, cluster.

    Edges are made for a block of vertices at a time by one matrix product, so the task holds the vectors and no
    square matrix. A vertex none of whose neighbours has changed since its last visit would keep its label and is passed over.
    """

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("id")
        x = np.stack(pdf["v"].to_numpy()).astype(float)
        x /= np.maximum(1e-12, np.linalg.norm(x, axis=1, keepdims=True))
        order = np.random.Generator(np.random.PCG64(seed)).permutation(len(x))
        return pd.DataFrame({"id": pdf["id"].to_numpy(), "cluster": majority_labels(x, order, threshold, max_iter)})

    return vectors.select(F.col(id_col).alias("id"), F.col(vector_col).alias("v"), F.lit(1).alias("g")).groupBy("g").applyInPandas(run, "id long, cluster long")
