"""Instance-level edge layers, for tests and small inputs: quadratic in the instances that share a value."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

COLUMN = {"lex": "head", "pos": "pos", "frame": "frame_id"}


def edge_layer(instances: DataFrame, layer: str) -> DataFrame:
    """verb, layer, src < dst, weight: 1 for an equal head or tag, -1 for one frame."""
    value = COLUMN[layer]
    a = instances.select("verb", F.col(value).alias("v"), F.col("instance_id").alias("src"))
    b = instances.select("verb", F.col(value).alias("v"), F.col("instance_id").alias("dst"))
    weight = -1.0 if layer == "frame" else 1.0
    return a.join(b, ["verb", "v"]).where("src < dst").select("verb", F.lit(layer).alias("layer"), "src", "dst", F.lit(weight).alias("weight"))


def multi_layer_edges(instances: DataFrame, layers: tuple[str, ...] = ("lex", "pos", "frame")) -> DataFrame:
    return reduce(DataFrame.unionByName, [edge_layer(instances, x) for x in layers])
