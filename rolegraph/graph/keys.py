"""Syntactic keys: the initial clusters."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolegraph.schema import require_columns

FOUR_CUES = ("voice", "side", "rel", "prep")
TWO_CUES = ("rel", "prep")


def syntactic_key(instances: DataFrame, cues: tuple[str, ...] = FOUR_CUES, init: str = "key") -> DataFrame:
    """Adds `cluster`: the cue tuple joined by bars. init='singleton' gives every instance its own."""
    if init == "singleton":
        return require_columns(instances, "instance_id").withColumn("cluster", F.col("instance_id"))
    require_columns(instances, *cues)
    return instances.withColumn("cluster", F.concat_ws("|", *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in cues]))
