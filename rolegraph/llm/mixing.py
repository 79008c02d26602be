"""Mixing sources to target weights: Sainte-Lague apportionment of equal-token blocks.

All words of the corpus are cut into equal blocks. The blocks go to sources by highest quotients
weight / (2k + 1), then each source's blocks go to its shards the same way, so every shard gets an
integer quota. Inside a shard documents stand in a seeded order on a line of words, and the quota
covers the line from its start, wrapping round for repeats. DataFrame functions only.

Edge cases: null or wordless texts have size 0 and are never taken; null sources form one source,
ranked last; a table without words takes nothing; repeated rows are separate rows, and which of two
equal rows is taken first does not change the multiset of results. Other columns of the input never
meet the working columns, as they travel in one struct.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from rolegraph.llm.common import load, require_columns, staged, word_count

#: A dimension table of at most this many rows may be broadcast; larger ones are joined by shuffle.
BROADCAST_ROWS = 2_000


def sainte_lague(weights: DataFrame, group: list[str], order: list[str], weight: str, seats: str) -> DataFrame:
    """Adds `quota`: the seats of each group dealt by highest quotients, ties by `order`.

    With S rows and N seats, rounding at the divisors W/(N-S/2) and W/(N+S/2) brackets every quota,
    so only about 2S quotients are ranked, however many seats there are.
    """
    whole = W.partitionBy(*group)
    near = lambda shift: F.floor(F.col(weight) * (F.col(seats) + shift * F.col("__n") / 2) / F.col("__w") + 0.5)
    held = (
        weights.where(F.col(weight) > 0)
        .withColumns({"__w": F.sum(F.col(weight).cast("double")).over(whole), "__n": F.count("*").over(whole)})
        .withColumn("__low", F.greatest(F.lit(0), near(-1) - 1).cast("long"))
        .withColumn("__high", (near(1) + 1).cast("long"))
        .withColumn("__open", F.col(seats) - F.sum("__low").over(whole))
    )
    ranked = W.partitionBy(*group).orderBy(F.col("__q").desc(), *[F.col(c).asc_nulls_last() for c in order])
    extra = (
        held.select(*group, *[c for c in order if c not in group], "__low", "__high", "__open", F.col(weight).alias("__x"))
        .withColumn("__k", F.explode(F.sequence(F.col("__low"), F.col("__high"))))
        .withColumn("__q", F.col("__x") / (2 * F.col("__k") + 1))
        .withColumn("__r", F.row_number().over(ranked))
    )
    keys = list(dict.fromkeys([*group, *order]))
    won = extra.groupBy(*keys).agg((F.first("__low") + F.sum((F.col("__r") <= F.col("__open")).cast("long"))).alias("quota"))
    return null_safe_join(weights, won, keys).withColumn("quota", F.coalesce("quota", F.lit(0).cast("long")))


def null_safe_join(left: DataFrame, right: DataFrame, on: list[str], small: bool = False) -> DataFrame:
    r = right.select(*[F.col(c).alias(f"__on_{c}") if c in on else F.col(c) for c in right.columns])
    cond = None
    for c in on:
        one = left[c].eqNullSafe(r[f"__on_{c}"])
        cond = one if cond is None else cond & one
    return left.join(F.broadcast(r) if small else r, cond, "left").drop(*[f"__on_{c}" for c in on])


def source_targets(sources: DataFrame, max_repeat: int = 3) -> DataFrame:
    """Water-filling: sources (source, source_size, weight) share all words by weight, none above its cap.

    Sorted by cap per weight, a source is capped exactly when the level left for it and its followers
    reaches its cap; the first uncapped one has the highest level of the uncapped, which holds for all of
    them. One window, no loop.
    """
    up = W.orderBy((F.col("cap") / F.col("weight")).asc(), F.col("rank").asc())
    whole = W.partitionBy()
    t = sources.withColumn("cap", F.col("source_size") * max_repeat).withColumn("__total", F.sum("source_size").over(whole))
    t = t.withColumns(
        {
            "__cap_before": F.sum("cap").over(up.rowsBetween(W.unboundedPreceding, -1)),
            "__weight_from": F.sum("weight").over(up.rowsBetween(0, W.unboundedFollowing)),
        }
    )
    left = F.col("__total") - F.coalesce("__cap_before", F.lit(0))
    t = t.withColumn("__level", left / F.col("__weight_from")).withColumn("__capped", F.col("cap") <= F.col("__level") * F.col("weight"))
    t = t.withColumn("__rest", F.max(F.when(~F.col("__capped"), F.col("__level"))).over(whole))
    return t.withColumn("target", F.when(F.col("__capped"), F.col("cap").cast("double")).otherwise(F.col("weight") * F.col("__rest"))).drop(
        "__cap_before", "__weight_from", "__level", "__capped", "__rest", "__total"
    )


def draw(seed: int, *cols: Column) -> Column:
    """A seeded 32-bit number that DuckDB can rebuild."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), *cols)), 1, 8), 16, 10).cast("long")


def mix_sources(
    docs: DataFrame,
    id_col: str = "doc_id",
    source_col: str = "source",
    text_col: str = "text",
    weights: tuple[int, ...] = (1, 2, 3),
    max_repeat: int = 3,
    block_words: int = 16,
    shard_rows: int = 20_000,
    seed: int = 7,
    carry: bool = False,
) -> DataFrame:
    """Per document: doc_id, size, source_size, target, taken (words, repeats counted).

    weights repeat over the sources in code point order. With carry=True the whole input row comes
    along as the struct column `row`.
    """
    require_columns(docs, id_col, source_col, text_col)
    text_id = F.coalesce(F.col(id_col).cast("string"), F.lit(""))
    rows = docs.select(
        F.col(id_col).alias("doc_id"),
        F.col(source_col).alias("source"),
        word_count(text_col).alias("size"),
        draw(seed, text_id).alias("place"),
        *([F.struct(*[docs[c] for c in docs.columns]).alias("row")] if carry else []),
    )
    slim = staged(rows.drop("row"))
    by_code_point = W.orderBy(F.col("source").asc_nulls_last())
    n = len(weights)
    sources = (
        slim.groupBy("source")
        .agg(F.sum("size").alias("source_size"), F.count("*").alias("source_rows"))
        .withColumn("rank", F.row_number().over(by_code_point).cast("long"))
        .withColumn("weight", F.element_at(F.array(*[F.lit(w).cast("long") for w in weights]), ((F.col("rank") - 1) % n + 1).cast("int")))
        .withColumn("shards", F.ceil(F.col("source_rows") / shard_rows).cast("long"))
    )
    sources = staged(
        sainte_lague(
            source_targets(sources, max_repeat).withColumn("blocks", F.floor(F.sum("source_size").over(W.partitionBy()) / block_words)),
            [],
            ["rank"],
            "target",
            "blocks",
        ).select("source", "source_size", "shards", "target", "quota"),
        1,
    )
    small = sources.count() <= BROADCAST_ROWS
    shard = F.pmod(F.floor(F.col("place") / 7), F.col("shards")).alias("shard")
    located = null_safe_join(slim, sources.select("source", "shards", F.col("quota").alias("source_quota")), ["source"], small)
    quotas = sainte_lague(
        located.groupBy("source", shard, "source_quota").agg(F.sum("size").alias("shard_size")), ["source"], ["shard"], "shard_size", "source_quota"
    ).select("source", "shard", "shard_size", F.least(F.col("quota") * block_words, F.col("shard_size") * max_repeat).alias("words"))
    placed = null_safe_join(rows, sources.select("source", "shards", "source_size", "target"), ["source"], small).withColumn("shard", shard)
    quotas = staged(quotas, 1)
    placed = null_safe_join(placed, quotas, ["source", "shard"], quotas.count() <= BROADCAST_ROWS)
    line = W.partitionBy("source", "shard").orderBy("place", F.col("doc_id").asc_nulls_last(), "size")
    begin = F.sum("size").over(line.rowsBetween(W.unboundedPreceding, 0)) - F.col("size")
    rest = F.col("words") % F.col("shard_size")
    return (
        placed.withColumn("begin", begin)
        .withColumn(
            "taken",
            F.when(
                F.col("size") > 0,
                F.floor(F.col("words") / F.col("shard_size")) * F.col("size")
                + F.greatest(F.lit(0).cast("long"), F.least(F.col("begin") + F.col("size"), rest) - F.col("begin")),
            )
            .otherwise(0)
            .cast("long"),
        )
        .select("doc_id", "size", "source_size", "target", "taken", *(["row"] if carry else []))
    )


def op5_mixing(spark, sf_dir: str) -> DataFrame:
    return mix_sources(load(spark, sf_dir, "documents"))


ORACLE = r"""
WITH d AS (
  SELECT doc_id, source, CAST(COALESCE(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size,
         CAST('0x' || substr(md5('7|' || COALESCE(CAST(doc_id AS VARCHAR), '')), 1, 8) AS BIGINT) AS place
  FROM documents),
s AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size, count(*) AS n_rows,
         row_number() OVER (ORDER BY source NULLS LAST) AS rnk FROM d GROUP BY source),
w AS (
  SELECT *, 1 + (rnk - 1) % 3 AS weight, 3 * source_size AS cap, CAST(ceil(n_rows / 20000) AS BIGINT) AS shards,
         CAST(sum(source_size) OVER () AS BIGINT) AS total FROM s),
lv AS (
  SELECT *, (total - COALESCE(sum(cap) OVER (ORDER BY cap / weight, rnk ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
            / CAST(sum(weight) OVER (ORDER BY cap / weight, rnk ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS DOUBLE) AS level FROM w),
lc AS (SELECT *, cap <= level * weight AS capped FROM lv),
tg AS (
  SELECT *, CASE WHEN capped THEN CAST(cap AS DOUBLE) ELSE weight * max(CASE WHEN NOT capped THEN level END) OVER () END AS target FROM lc),
q AS (
  SELECT rnk, k, row_number() OVER (ORDER BY target / (2 * k + 1) DESC, rnk) AS r, total // 16 AS seats
  FROM (SELECT rnk, target, total, unnest(range(0, CAST(floor(target / 16) AS BIGINT) + 3)) AS k FROM tg WHERE target > 0)),
sq AS (SELECT rnk, count(*) AS quota FROM q WHERE r <= seats GROUP BY rnk),
p AS (
  SELECT d.*, tg.source_size, tg.target, tg.rnk, (d.place // 7) % tg.shards AS shard, COALESCE(sq.quota, 0) AS quota
  FROM d JOIN tg ON d.source IS NOT DISTINCT FROM tg.source LEFT JOIN sq ON sq.rnk = tg.rnk),
ss AS (SELECT rnk, shard, quota, CAST(sum(size) AS BIGINT) AS shard_size FROM p GROUP BY rnk, shard, quota),
k2 AS (
  SELECT rnk, shard, quota, row_number() OVER (PARTITION BY rnk ORDER BY shard_size / (2 * k + 1) DESC, shard) AS r
  FROM (SELECT *, unnest(range(0, CAST(quota AS BIGINT))) AS k FROM ss WHERE shard_size > 0)),
hq AS (SELECT rnk, shard, count(*) AS quota FROM k2 WHERE r <= quota GROUP BY rnk, shard),
f AS (
  SELECT p.*, ss.shard_size, least(COALESCE(hq.quota, 0) * 16, 3 * ss.shard_size) AS words,
         CAST(sum(p.size) OVER (PARTITION BY p.rnk, p.shard ORDER BY place, doc_id NULLS LAST, p.size ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) - p.size AS b
  FROM p JOIN ss ON p.rnk = ss.rnk AND p.shard = ss.shard LEFT JOIN hq ON hq.rnk = p.rnk AND hq.shard = p.shard)
SELECT doc_id, size, source_size, target,
       CAST(CASE WHEN size > 0 THEN (words // shard_size) * size + greatest(0, least(b + size, words % shard_size) - b) ELSE 0 END AS BIGINT) AS taken
FROM f
"""
