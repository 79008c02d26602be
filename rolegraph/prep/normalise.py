"""Normalisation of tokens and of argument heads."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W


def normalise_lemma(lemma: Column, number_token: str = "CD") -> Column:
    """Lower case; numbers become a placeholder, a money sign in front stays."""
    low = F.lower(lemma)
    return F.when(low.rlike(r"^\$[0-9][0-9.,]*$"), F.lit("$" + number_token)).when(low.rlike(r"^[0-9][0-9.,]*$"), F.lit(number_token)).otherwise(low)


_NUMBER = re.compile(r"(\$?)[0-9][0-9.,]*")


def number_lemma(low: str, number_token: str = "CD") -> str:
    """normalise_lemma of a word in lower case, in Python."""
    found = _NUMBER.fullmatch(low)
    return found[1] + number_token if found else low


def normalise_tokens(sentences: DataFrame, number_token: str = "CD") -> DataFrame:
    return sentences.withColumn("tokens", F.transform("tokens", lambda t: t.withField("lemma", normalise_lemma(F.coalesce(t["lemma"], t["form"]), number_token))))


def proper_noun_heads(sentences: DataFrame) -> DataFrame:
    """The lemma of every proper noun in a run of them becomes the run's member that is most frequent in the corpus.

    Counting is one aggregation; the counts come back to each token by a join on the lemma. A run is what keeps the
    distance between a noun's number and its rank, so runs are groups and tokens are not compared with one another.
    """
    tokens = sentences.select("sent_id", F.explode("tokens").alias("t"))
    nouns = tokens.where(F.col("t.pos").startswith("NNP")).select("sent_id", "t.idx", "t.lemma")
    counts = nouns.groupBy("lemma").agg(F.count("*").alias("n"))
    run = F.col("idx") - F.row_number().over(W.partitionBy("sent_id").orderBy("idx"))
    best = nouns.withColumn("run", run).join(counts, "lemma").groupBy("sent_id", "run").agg(
        F.max(F.struct("n", (-F.col("idx")).alias("first"), "lemma"))["lemma"].alias("best"), F.min("idx").alias("low"), F.max("idx").alias("high")
    )
    runs = best.groupBy("sent_id").agg(F.collect_list(F.struct("low", "high", "best")).alias("names"))
    joined = sentences.join(runs, "sent_id", "left")

    def head(t: Column) -> Column:
        mine = F.filter("names", lambda x: (x["low"] <= t["idx"]) & (t["idx"] <= x["high"]))
        return F.coalesce(F.get(mine, F.lit(0))["best"], t["lemma"])

    fixed = F.transform("tokens", lambda t: F.when(t["pos"].startswith("NNP"), t.withField("lemma", head(t))).otherwise(t))
    return joined.withColumn("tokens", fixed).drop("names")


def named_by_run(runs: DataFrame) -> DataFrame:
    """Proper nouns by the member of their run that is most frequent in the corpus (lemma, n), from different runs and how often they occur."""
    members = runs.select(F.sha2(F.array_join("names", "\0"), 256).alias("run"), "n", F.posexplode("names").alias("at", "lemma"))
    counts = members.groupBy("lemma").agg(F.sum("n").alias("total"))
    best = members.join(counts, "lemma").groupBy("run").agg(F.max(F.struct("total", (-F.col("at")).alias("first"), "lemma"))["lemma"].alias("lemma"), (F.max("n") * F.count("*")).alias("n"))
    return best.groupBy("lemma").agg(F.sum("n").alias("n"))


def drop_split_roles(arguments: DataFrame) -> DataFrame:
    """Without continued (C-) and referring (R-) gold roles."""
    return arguments.where(F.col("gold").isNull() | ~F.col("gold").rlike("^[CR]-"))
