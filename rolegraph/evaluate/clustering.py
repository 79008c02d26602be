"""Purity, collocation and F1 from one contingency of verb, cluster and gold role."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def contingency(assignment: DataFrame, *extra: str) -> DataFrame:
    """verb, cluster, gold (null: NONE), n."""
    return assignment.groupBy(*extra, "verb", "cluster", F.coalesce("gold", F.lit("NONE")).alias("gold")).agg(F.count("*").alias("n"))


def f1(pu: Column, co: Column) -> Column:
    return F.coalesce(F.try_divide(2 * pu * co, pu + co), F.lit(0.0))


def hits(table: DataFrame, *extra: str) -> DataFrame:
    """verb, n, pu_hits, co_hits: instances in the majority role of their cluster, and in the main cluster of their role."""
    pu = table.groupBy(*extra, "verb", "cluster").agg(F.max("n").alias("h"), F.sum("n").alias("n")).groupBy(*extra, "verb").agg(F.sum("h").alias("pu_hits"), F.sum("n").alias("n"))
    co = table.groupBy(*extra, "verb", "gold").agg(F.max("n").alias("h")).groupBy(*extra, "verb").agg(F.sum("h").alias("co_hits"))
    return pu.join(co, [*extra, "verb"])


def evaluate(assignment: DataFrame, average: str = "micro", by: tuple[str, ...] = (), percent: bool = True) -> DataFrame:
    """n, pu, co, f1 (rounded, in percent): micro over verbs, macro (mean over verbs) or per verb ('verb')."""
    table = hits(contingency(assignment, *by), *by)
    scale = 100.0 if percent else 1.0
    if average == "macro":
        each = table.select(*by, "n", (F.col("pu_hits") / F.col("n")).alias("p"), (F.col("co_hits") / F.col("n")).alias("c"))
        summed = each.groupBy(*by).agg(F.sum("n").alias("n"), F.avg("p").alias("p"), F.avg("c").alias("c"))
        p, c = F.col("p"), F.col("c")
    else:
        keys = [*by, "verb"] if average == "verb" else list(by)
        summed = table.groupBy(*keys).agg(F.sum("n").alias("n"), F.sum("pu_hits").alias("ph"), F.sum("co_hits").alias("ch"))
        p, c = F.col("ph") / F.col("n"), F.col("ch") / F.col("n")
        by = tuple(keys)
    return summed.select(*by, "n", *[F.round(scale * x, 6).alias(name) for x, name in ((p, "pu"), (c, "co"), (f1(p, c), "f1"))])


def compare(methods: dict[str, DataFrame], average: str = "micro") -> DataFrame:
    """One evaluation row a method, with a column `method`."""
    out = None
    for name, assignment in methods.items():
        row = evaluate(assignment, average).select(F.lit(name).alias("method"), "*")
        out = row if out is None else out.unionByName(row)
    return out


def verdict(model: DataFrame, baseline: DataFrame) -> DataFrame:
    """adequate: purity above the baseline's; non_trivial: F1 above it."""
    b = baseline.select(F.col("pu").alias("base_pu"), F.col("f1").alias("base_f1"))
    return model.crossJoin(F.broadcast(b)).select("*", (F.col("pu") > F.col("base_pu")).alias("adequate"), (F.col("f1") > F.col("base_f1")).alias("non_trivial"))
