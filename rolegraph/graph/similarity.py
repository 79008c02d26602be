"""Scores of cluster pairs, each layer by itself, from collapsed counts.

A pair without a row scores 0. `how` is avgmax (mean best alignment, many to one), cosine,
density (mean over all instance pairs) or matching (best one-to-one alignment); the frame layer is
negative, and uses avgmax in place of cosine.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rolegraph.graph.collapse import Collapsed


def _with_sizes(pairs: DataFrame, sizes: DataFrame) -> DataFrame:
    k = sizes.select("verb", F.col("cluster").alias("k"), F.col("size").alias("nk"))
    l_ = sizes.select("verb", F.col("cluster").alias("l"), F.col("size").alias("nl"))
    return pairs.join(k, ["verb", "k"]).join(l_, ["verb", "l"])


def pair_scores(collapsed: Collapsed, layer: str, how: str = "avgmax") -> DataFrame:
    """verb, layer, k, l, score for pairs k < l with a nonzero score."""
    if layer == "frame":
        pairs = frame_pairs(collapsed.signatures)
        sign = -1
    else:
        one = collapsed.hist.where(F.col("layer") == layer)
        a = one.select("verb", "value", F.col("cluster").alias("k"), F.col("n").alias("a"))
        b = one.select("verb", "value", F.col("cluster").alias("l"), F.col("n").alias("b"))
        pairs = a.join(b, ["verb", "value"]).where("k < l").withColumn("frames", F.lit(1))
        sign = 1
    sums = pairs.groupBy("verb", "k", "l").agg(
        F.sum((F.col("a") + F.col("b")) * F.col("frames")).alias("touched"),
        F.sum(F.col("a") * F.col("b") * F.col("frames")).alias("dot"),
        F.sum(F.least("a", "b") * F.col("frames")).alias("overlap"),
    )
    if how == "cosine" and layer != "frame":
        norms = collapsed.hist.where(F.col("layer") == layer).groupBy("verb", "cluster").agg(F.sum(F.col("n") * F.col("n")).alias("size"))
        score: Column = F.col("dot") / F.sqrt(F.col("nk").cast("double") * F.col("nl"))
        scored = _with_sizes(sums, norms)
    else:
        total = F.col("nk") + F.col("nl")
        score = {
            "avgmax": F.col("touched") / total,
            "cosine": F.col("touched") / total,
            "density": F.col("dot") / (F.col("nk") * F.col("nl")),
            "matching": 2 * F.col("overlap") / total,
        }[how]
        scored = _with_sizes(sums, collapsed.sizes)
    return scored.select("verb", F.lit(layer).alias("layer"), "k", "l", (sign * score).alias("score"))


def frame_pairs(signatures: DataFrame) -> DataFrame:
    """Cluster pairs that meet in frames, from signatures: verb, k, l, their counts there, and how many such frames."""
    one = F.col("signature")
    pairs = F.flatten(
        F.transform(one, lambda x: F.transform(F.filter(one, lambda y: y["cluster"] > x["cluster"]), lambda y: F.struct(x["cluster"].alias("k"), y["cluster"].alias("l"), x["n"].alias("a"), y["n"].alias("b"))))
    )
    return signatures.where(F.size("signature") > 1).select("verb", "frames", F.inline(pairs))


def wide_scores(collapsed: Collapsed, how: str = "cosine", layers: tuple[str, ...] = ("lex", "pos", "frame")) -> DataFrame:
    """Pairs with a lexical score, which alone can become positive, and their other layers (0 where absent)."""
    out = pair_scores(collapsed, "lex", how).select("verb", "k", "l", F.col("score").alias("lex"))
    for layer in ("pos", "frame"):
        if layer in layers:
            other = pair_scores(collapsed, layer, how).select("verb", "k", "l", F.col("score").alias(layer))
            out = out.join(other, ["verb", "k", "l"], "left").withColumn(layer, F.coalesce(layer, F.lit(0.0)))
        else:
            out = out.withColumn(layer, F.lit(1.0 if layer == "pos" else 0.0))
    return out
