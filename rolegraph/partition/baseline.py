"""Syntactic baseline, trivial extremes, and the initial clusters as they are."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W


def syntactic_baseline(instances: DataFrame, n_clusters: int = 22, scope: str = "verb") -> DataFrame:
    """Adds `cluster`: the most frequent relations each have one, all others share 'default'.

    Relations are ranked inside the verb or, with scope='corpus', over all verbs; ties by name.
    """
    keys = ["verb"] if scope == "verb" else []
    counts = instances.groupBy(*keys, "rel").agg(F.count("*").alias("__n"))
    rank = F.row_number().over(W.partitionBy(*keys).orderBy(F.col("__n").desc(), "rel"))
    top = counts.withColumn("__r", rank).where(F.col("__r") < n_clusters).select(*keys, "rel", F.col("rel").alias("__own"))
    joined = instances.drop("cluster").join(top, [*keys, "rel"], "left")
    return joined.withColumn("cluster", F.coalesce("__own", F.lit("default"))).drop("__own")


def singleton_assignment(instances: DataFrame) -> DataFrame:
    return instances.withColumn("cluster", F.col("instance_id"))


def single_cluster_assignment(instances: DataFrame) -> DataFrame:
    return instances.withColumn("cluster", F.lit("all"))
