"""The decision list over layer scores: vetoes of frame and tag first, then the lexical score."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

TOLERANCE = 1e-12


def combine_layers(scores: DataFrame, alpha: float, beta: float, gamma: float) -> DataFrame:
    """Adds `combined`: -1 below alpha (frame) or beta (pos), the lexical score if above gamma, otherwise 0."""
    value = (
        F.when(F.col("frame") < alpha - TOLERANCE, -1.0)
        .when(F.col("pos") < beta - TOLERANCE, -1.0)
        .when(F.col("lex") > gamma + TOLERANCE, F.col("lex"))
        .otherwise(0.0)
    )
    return scores.withColumn("combined", value)
