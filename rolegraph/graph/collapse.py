"""Sufficient statistics of a clustered corpus: sizes, histograms, frame signatures, Gram rows.

Feature values are compared for equality only, so every score of two clusters is a function of these
counts; instances are read once and never paired.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Collapsed:
    sizes: DataFrame  # verb, cluster, size
    hist: DataFrame  # verb, cluster, layer, value, n
    signatures: DataFrame  # verb, signature array<struct<cluster, n>>, frames


def collapse(instances: DataFrame) -> Collapsed:
    """Counts of clustered instances. A null head or tag counts in the size and matches nothing; a null frame is no frame."""
    cells = cells_of(instances)
    sizes = cells.groupBy("verb", "cluster").agg(F.sum("n").alias("size"))
    layered = cells.select("verb", "cluster", "n", F.inline(F.array(F.struct(F.lit("lex").alias("layer"), F.col("head").alias("value")), F.struct(F.lit("pos").alias("layer"), F.col("pos").alias("value")))))
    hist = layered.where("value IS NOT NULL").groupBy("verb", "cluster", "layer", "value").agg(F.sum("n").alias("n"))
    return Collapsed(sizes, hist, frame_signatures(instances))


def cells_of(instances: DataFrame) -> DataFrame:
    """verb, cluster, head, pos, n: sizes and histograms are sums of these."""
    return instances.groupBy("verb", "cluster", "head", "pos").agg(F.count("*").alias("n"))


def frame_signatures(instances: DataFrame) -> DataFrame:
    """How many frames of a verb hold the same clusters equally often. A frame has few arguments, so its list is short."""
    per_frame = instances.where("frame_id IS NOT NULL").groupBy("verb", "frame_id", "cluster").agg(F.count("*").alias("n"))
    signed = per_frame.groupBy("verb", "frame_id").agg(F.array_sort(F.collect_list(F.struct("cluster", "n"))).alias("signature"))
    return signed.groupBy("verb", "signature").agg(F.count("*").alias("frames"))


def gram(hist: DataFrame) -> DataFrame:
    """Dot products of the histograms of cluster pairs k <= l that share a value: verb, layer, k, l, dot."""
    right = hist.select("verb", "layer", "value", F.col("cluster").alias("l"), F.col("n").alias("m"))
    left = hist.select("verb", "layer", "value", F.col("cluster").alias("k"), "n")
    both = left.join(right, ["verb", "layer", "value"]).where("k <= l")
    return both.groupBy("verb", "layer", "k", "l").agg(F.sum(F.col("n") * F.col("m")).alias("dot"))
