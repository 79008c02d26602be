"""Sign test of two methods over random subsamples, drawn by hash in one pass."""

from __future__ import annotations

from math import exp, lgamma, log

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from rolegraph.evaluate.clustering import contingency, f1, hits


def binomial_tail(n: int, wins: int) -> float:
    """P(at least `wins` of n fair draws)."""
    if n == 0:
        return 1.0
    half = n * log(0.5)
    return min(1.0, sum(exp(lgamma(n + 1) - lgamma(k + 1) - lgamma(n - k + 1) + half) for k in range(wins, n + 1)))


def subsample_scores(a: DataFrame, b: DataFrame, m: int = 2_000, n_samples: int = 100, seed: int = 42) -> DataFrame:
    """sample, f1_a, f1_b. A subsample holds the m instances with the least hash of (instance, sample).

    Only instances whose hash lies below a loose bound are ranked, so the rows that meet per sample
    stay near m whatever the corpus size.
    """
    both = a.select("instance_id", "verb", "gold", F.col("cluster").alias("ca")).join(b.select("instance_id", F.col("cluster").alias("cb")), "instance_id")
    total = a.count()
    share = min(1.0, (m + 6 * m**0.5 + 50) / max(1, total))
    drawn = both.withColumn("sample", F.explode(F.sequence(F.lit(0), F.lit(n_samples - 1)))).withColumn("h", F.xxhash64("instance_id", "sample", F.lit(seed)))
    near = drawn.where(F.col("h") < F.lit(int(-(2**63) + share * (2**64 - 1))))
    ranked = near.withColumn("r", F.row_number().over(W.partitionBy("sample").orderBy("h", "instance_id"))).where(F.col("r") <= m)
    scores = None
    for side in ("a", "b"):
        table = hits(contingency(ranked.withColumn("cluster", F.col(f"c{side}")), "sample"), "sample")
        sums = table.groupBy("sample").agg(F.sum("n").alias("n"), F.sum("pu_hits").alias("p"), F.sum("co_hits").alias("c"))
        one = sums.select("sample", f1(F.col("p") / F.col("n"), F.col("c") / F.col("n")).alias(f"f1_{side}"))
        scores = one if scores is None else scores.join(one, "sample")
    return scores


def sign_test(a: DataFrame, b: DataFrame, m: int = 2_000, n_samples: int = 100, seed: int = 42) -> DataFrame:
    """n_samples, wins of a, ties (left out), one-sided p_value, significant at 0.001."""
    s = subsample_scores(a, b, m, n_samples, seed).agg(
        F.count("*").alias("n"), F.count_if(F.col("f1_a") > F.col("f1_b")).alias("w"), F.count_if(F.col("f1_a") == F.col("f1_b")).alias("t")
    ).first()
    p = binomial_tail(s["n"] - s["t"], s["w"])
    return a.sparkSession.createDataFrame([(s["n"], s["w"], s["t"], p, p < 0.001)], "n_samples long, wins long, ties long, p_value double, significant boolean")
