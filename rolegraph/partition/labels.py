"""Role names for induced clusters, and heads replaced by word classes."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W


def label_instances(assignment: DataFrame) -> DataFrame:
    """Adds `role`: R0 for the verb's largest cluster, R1 for the next, and so on."""
    sizes = assignment.groupBy("verb", "cluster").agg(F.count("*").alias("__n"))
    rank = F.dense_rank().over(W.partitionBy("verb").orderBy(F.col("__n").desc(), "cluster")) - 1
    return assignment.join(sizes.select("verb", "cluster", F.concat(F.lit("R"), rank.cast("string")).alias("role")), ["verb", "cluster"])


def role_profile(instances: DataFrame, raw: DataFrame) -> DataFrame:
    """verb, role, n, heads (different ones) of instances under the map of `agglomerate_raw`, named as label_instances names roles; counts are joined, not instances."""
    to = raw.where("kind = 'map'").select("verb", F.col("a").alias("cluster"), F.col("b").alias("final"))
    counted = instances.groupBy("verb", "cluster", "head").agg(F.count("*").alias("n")).join(to, ["verb", "cluster"]).groupBy("verb", "final", "head").agg(F.sum("n").alias("n"))
    found = counted.groupBy("verb", "final").agg(F.sum("n").alias("n"), F.count("head").alias("heads"))
    rank = F.row_number().over(W.partitionBy("verb").orderBy(F.col("n").desc(), "final")) - 1
    return found.select("verb", F.concat(F.lit("R"), rank.cast("string")).alias("role"), "n", "heads")


def map_heads(instances: DataFrame, head_map: DataFrame) -> DataFrame:
    """Heads replaced by their word class (columns word, class_id); others stay."""
    m = head_map.select(F.col("word").alias("head"), F.concat(F.lit("w"), F.col("class_id").cast("string")).alias("__c"))
    return instances.join(m, "head", "left").withColumn("head", F.coalesce("__c", "head")).drop("__c")


def word_classes(pairs: DataFrame, k: int = 20, window: int = 120) -> DataFrame:
    """Word classes (word, class_id) by bottom-up merging with least loss of adjacent mutual information.

    pairs: (a, b, n) counts of adjacent words. The `window` most frequent words are merged to k classes; that
    table is window squared, whatever the corpus. Every other word then joins the class whose neighbours
    are most like its own: the one with the highest sum, over its neighbours' classes, of counts times log
    odds against the two classes meeting by chance. A word that never stands beside a classed one joins class 0.
    """
    words = pairs.select(F.col("a").alias("word"), "n").unionByName(pairs.select(F.col("b").alias("word"), "n")).groupBy("word").agg(F.sum("n").alias("n"))
    top = words.orderBy(F.col("n").desc(), "word").limit(window)
    small = pairs.join(F.broadcast(top.select(F.col("word").alias("a"))), "a").join(F.broadcast(top.select(F.col("word").alias("b"))), "b").groupBy("a", "b").agg(F.sum("n").alias("n"))
    first = F.broadcast(merged_classes(small, k))
    named = lambda c: first.select(F.col("word").alias(c), F.col("class_id").alias(f"c{c}"))
    table = small.join(named("a"), "a").join(named("b"), "b").groupBy("ca", "cb").agg(F.sum("n").alias("n"))  # k squared rows at most
    share = lambda c: F.sum("n").over(W.partitionBy(c))
    total = F.sum("n").over(W.partitionBy())
    odds = table.withColumn("w", F.log((F.col("n") + 0.5) * total / (share("ca") * share("cb"))))
    after = pairs.join(named("b"), "b").groupBy(F.col("a").alias("word"), F.lit(True).alias("left"), F.col("cb").alias("near")).agg(F.sum("n").alias("n"))
    before = pairs.join(named("a"), "a").groupBy(F.col("b").alias("word"), F.lit(False).alias("left"), F.col("ca").alias("near")).agg(F.sum("n").alias("n"))
    rules = odds.select(F.lit(True).alias("left"), F.col("cb").alias("near"), F.col("ca").alias("class_id"), "w").unionByName(odds.select(F.lit(False).alias("left"), F.col("ca").alias("near"), F.col("cb").alias("class_id"), "w"))
    rest = after.unionByName(before).join(F.broadcast(top.select("word")), "word", "left_anti")
    scored = rest.join(F.broadcast(rules), ["left", "near"]).groupBy("word", "class_id").agg(F.round(F.sum(F.col("n") * F.col("w")), 6).alias("s"))
    best = scored.groupBy("word").agg(F.max(F.struct("s", (-F.col("class_id")).alias("c"))).alias("m")).select("word", (-F.col("m.c")).alias("class_id"))
    others = words.select("word").join(F.broadcast(first.select("word")), "word", "left_anti").join(best, "word", "left")
    return first.unionByName(others.select("word", F.coalesce("class_id", F.lit(0).cast("long")).alias("class_id")))


def merged_classes(small: DataFrame, k: int) -> DataFrame:
    """The window's words and their classes; small: (a, b, n) among them."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        words = sorted(set(pdf["a"]) | set(pdf["b"]))
        at = {w: i for i, w in enumerate(words)}
        m = np.zeros((len(words), len(words)))
        np.add.at(m, (pdf["a"].map(at).to_numpy(), pdf["b"].map(at).to_numpy()), pdf["n"].to_numpy(float))
        m /= m.sum()
        group = [[i] for i in range(len(words))]

        def information(x: np.ndarray) -> float:
            row, col = x.sum(1, keepdims=True), x.sum(0, keepdims=True)
            part = np.divide(x, row * col, out=np.ones_like(x), where=x > 0)
            return float((x * np.log(part)).sum())

        while len(group) > k:
            # The lightest class joins the one that loses least.
            i = int((m.sum(0) + m.sum(1)).argmin())
            best = None
            for j in range(len(group)):
                if j != i:
                    x = m.copy()
                    x[j] += x[i]
                    x[:, j] += x[:, i]
                    x = np.delete(np.delete(x, i, 0), i, 1)
                    value = information(x)
                    if best is None or value > best[0] + 1e-15:
                        best = (value, j, x)
            _, j, m = best
            group[j] += group[i]
            del group[i]
        return pd.DataFrame([(words[w], g) for g, members in enumerate(group) for w in members], columns=["word", "class_id"])

    return small.withColumn("g", F.lit(1)).groupBy("g").applyInPandas(lambda pdf: run(pdf[["a", "b", "n"]]), "word string, class_id long")
