"""Reports over assignments and instances: per role, per verb, bins, overlap, consistency, profiles."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from rolegraph.evaluate.clustering import contingency, evaluate, f1


def per_verb(assignment: DataFrame, verbs: list[str] | None = None) -> DataFrame:
    return evaluate(assignment if verbs is None else assignment.where(F.col("verb").isin(verbs)), "verb")


def per_role(assignment: DataFrame, weight: str = "instances", roles: str = "all") -> DataFrame:
    """gold, n, pu, co, f1. Purity over clusters whose majority is the role (ties to the lesser name),
    weighted by instances or plain over clusters; collocation in each verb's main cluster of the role."""
    table = contingency(assignment if roles == "all" else assignment.where(F.col("gold").rlike("^A[0-9A]$")))
    by_cluster = W.partitionBy("verb", "cluster")
    major = table.withColumns({"total": F.sum("n").over(by_cluster), "r": F.row_number().over(by_cluster.orderBy(F.col("n").desc(), "gold"))}).where("r = 1")
    ratio = F.sum("n") / F.sum("total") if weight == "instances" else F.avg(F.col("n") / F.col("total"))
    pu = major.groupBy("gold").agg(ratio.alias("p"))
    co = table.groupBy("verb", "gold").agg(F.max("n").alias("h"), F.sum("n").alias("n")).groupBy("gold").agg(F.sum("n").alias("n"), (F.sum("h") / F.sum("n")).alias("c"))
    p, c = F.coalesce("p", F.lit(0.0)), F.col("c")
    return co.join(pu, "gold", "left").select("gold", "n", *[F.round(100 * x, 6).alias(k) for x, k in ((p, "pu"), (c, "co"), (f1(p, c), "f1"))])


def scores_by_bin(assignment: DataFrame, lexicon: DataFrame, column: str) -> DataFrame:
    """Evaluation by a property of the verb (polysemy, alternations)."""
    return evaluate(assignment.join(lexicon.select("verb", column), "verb"), by=(column,))


def consistency(assignment: DataFrame, column: str = "cluster") -> DataFrame:
    """Mean number of distinct clusters (or gold roles) that a head has with a verb."""
    each = assignment.where("head IS NOT NULL").groupBy("verb", "head").agg(F.count_distinct(column).alias("k"))
    return each.agg(F.count("*").alias("pairs"), F.round(F.avg("k"), 6).alias("mean_clusters"))


def _assign(n: np.ndarray) -> float:
    """Largest total of a one-to-one matching of rows and columns (shortest augmenting paths)."""
    cost = -n if n.shape[0] <= n.shape[1] else -n.T
    rows, cols = cost.shape
    u, v, match = np.zeros(rows + 1), np.zeros(cols + 1), np.zeros(cols + 1, int)
    for i in range(1, rows + 1):
        match[0], j0 = i, 0
        low, way, used = np.full(cols + 1, np.inf), np.zeros(cols + 1, int), np.zeros(cols + 1, bool)
        while True:
            used[j0] = True
            slack = cost[match[j0] - 1] - u[match[j0]] - v[1:]
            better = ~used[1:] & (slack < low[1:])
            low[1:][better], way[1:][better] = slack[better], j0
            j1 = int(np.where(used[1:], np.inf, low[1:]).argmin()) + 1
            delta = low[j1]
            u[match[used]] += delta
            v[used] -= delta
            low[~used] -= delta
            j0 = j1
            if match[j0] == 0:
                break
        while j0:
            match[j0] = match[way[j0]]
            j0 = way[j0]
    return float(-sum(cost[match[j] - 1, j - 1] for j in range(1, cols + 1) if match[j]))


def assignment_overlap(a: DataFrame, b: DataFrame, match: str = "greedy") -> DataFrame:
    """verb, n, overlap: percent of instances on which two clusterings agree under a matching of their clusters.

    match: greedy or optimal one-to-one, or largest (each cluster of a with its main cluster of b).
    """
    both = a.select("instance_id", "verb", F.col("cluster").alias("ca")).join(b.select("instance_id", F.col("cluster").alias("cb")), "instance_id")
    table = both.groupBy("verb", "ca", "cb").agg(F.count("*").alias("n"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        total = int(pdf["n"].sum())
        if match == "largest":
            agreed = float(pdf.groupby("ca")["n"].max().sum())
        elif match == "optimal":
            agreed = _assign(pdf.pivot_table(index="ca", columns="cb", values="n", fill_value=0).to_numpy(float))
        else:
            agreed, rows, cols = 0.0, set(), set()
            for x in pdf.sort_values(["n", "ca", "cb"], ascending=[False, True, True]).itertuples():
                if x.ca not in rows and x.cb not in cols:
                    agreed += x.n
                    rows.add(x.ca)
                    cols.add(x.cb)
        return pd.DataFrame({"verb": [pdf["verb"].iloc[0]], "n": [total], "overlap": [round(100 * agreed / total, 6)]})

    return table.groupBy("verb").applyInPandas(run, "verb string, n long, overlap double")


def overlap_bins(overlap: DataFrame) -> DataFrame:
    """Verbs by overlap: exactly 0, ten bins open below and closed above, and exactly 100; with mean verb frequency."""
    bin_ = F.when(F.col("overlap") == 0, 0).when(F.col("overlap") == 100, 11).otherwise(F.ceil(F.col("overlap") / 10)).cast("int")
    return overlap.groupBy(bin_.alias("bin")).agg(F.count("*").alias("verbs"), F.round(F.avg("n"), 6).alias("mean_frequency"), F.round(F.avg("overlap"), 6).alias("mean_overlap"))


def position_role_table(instances: DataFrame, top: int = 8) -> DataFrame:
    """Counts of relation by role for the most frequent relations, with marginals (null: all)."""
    best = instances.groupBy("rel").agg(F.count("*").alias("n")).orderBy(F.col("n").desc(), "rel").limit(top).select("rel")
    return instances.join(F.broadcast(best), "rel").cube("rel", "gold").agg(F.count("*").alias("n"))


def position_role_pivot(instances: DataFrame, roles: list[str]) -> DataFrame:
    return instances.groupBy("rel").pivot("gold", roles).agg(F.count(F.lit(1))).na.fill(0)


def relation_distribution(instances: DataFrame, column: str = "rel") -> DataFrame:
    """Relations by falling count, with their share of all."""
    n = instances.groupBy(column).agg(F.count("*").alias("n"))
    return n.select(column, "n", F.round(F.col("n") / F.sum("n").over(W.partitionBy()), 6).alias("share"), F.row_number().over(W.orderBy(F.col("n").desc(), column)).alias("rank"))


def corpus_profile(instances: DataFrame, approximate: bool = False) -> DataFrame:
    """Sparsity: mean distinct heads a verb, arguments a frame."""
    distinct = F.approx_count_distinct("head") if approximate else F.count_distinct("head")
    verbs = instances.groupBy("verb").agg(distinct.alias("h"), F.count("*").alias("n"), F.count_distinct("frame_id").alias("f"))
    return verbs.agg(
        F.count("*").alias("verbs"), F.sum("n").alias("instances"), F.sum("f").alias("frames"),
        F.round(F.avg("h"), 6).alias("heads_per_verb"), F.round(F.sum("n") / F.sum("f"), 6).alias("args_per_frame"),
    )


def cluster_profile(assignment: DataFrame, k: int = 5, heads: int = 10, verb: str | None = None) -> DataFrame:
    """The largest clusters of each verb with their most frequent heads."""
    rows = assignment if verb is None else assignment.where(F.col("verb") == verb)
    counts = rows.groupBy("verb", "cluster", "head").agg(F.count("*").alias("n"))
    sizes = counts.groupBy("verb", "cluster").agg(F.sum("n").alias("size"))
    top = sizes.withColumn("cluster_rank", F.row_number().over(W.partitionBy("verb").orderBy(F.col("size").desc(), "cluster"))).where(F.col("cluster_rank") <= k)
    ranked = counts.where("head IS NOT NULL").withColumn("head_rank", F.row_number().over(W.partitionBy("verb", "cluster").orderBy(F.col("n").desc(), "head"))).where(F.col("head_rank") <= heads)
    return top.join(ranked, ["verb", "cluster"]).select("verb", "cluster_rank", "cluster", "size", "head_rank", "head", "n")


def identification_pr(found: DataFrame, gold: DataFrame) -> DataFrame:
    """Precision and recall of found argument instances."""
    f = found.select("instance_id", F.lit(1).alias("f"))
    g = gold.select("instance_id", F.lit(1).alias("g"))
    sums = f.join(g, "instance_id", "full").agg(F.sum("f").alias("found"), F.sum("g").alias("gold"), F.sum(F.col("f") * F.col("g")).alias("both"))
    return sums.select("found", "gold", "both", F.round(100 * F.col("both") / F.col("found"), 6).alias("precision"), F.round(100 * F.col("both") / F.col("gold"), 6).alias("recall"))
