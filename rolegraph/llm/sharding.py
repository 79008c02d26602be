"""Sharding by balanced label propagation over documents linked by equal texts.

Every document starts in the shard that its key's hash names. In each round a group of linked
documents votes, by bytes, for the shard most of it is in; its other members ask to move there, and
each shard admits movers up to its capacity quota. The graph of a group is a clique, so the votes of
all neighbours are one histogram a group, and a round joins (group, shard) rows only, never pairs. A
group above the largest share of a shard is dealt into pieces that are placed one by one. A last
step levels the shards to the byte, moving the smallest unlinked documents. DataFrame functions only.

Edge cases: a null text counts one byte and is linked with nothing, an empty text is a text; ties of
votes are drawn by a hash of group and shard; repeated rows are members of one group; an empty table gives no rows.
Other columns of the input travel in one struct and cannot clash.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from rolegraph.llm.common import load, require_columns, staged, text_bytes


def shard_documents(
    docs: DataFrame,
    n_shards: int = 8,
    id_col: str = "doc_id",
    text_col: str = "text",
    rounds: int = 4,
    fill: float = 0.95,
    piece: float = 0.25,
    cell_rows: int = 20_000,
    carry: bool = False,
) -> DataFrame:
    """Per document: doc_id, size, text_crc32, law, shard, slot, grown_shard.

    fill: the part of a shard that linked documents may take; piece: the largest part of a shard that one group
    may claim; cell_rows: rows that one sort of the levelling and slot steps sees on average.
    """
    require_columns(docs, id_col, text_col)
    text = F.col(text_col)
    rows = docs.select(
        F.col(id_col).alias("doc_id"),
        (text_bytes(text_col) + 1).alias("size"),
        F.crc32(F.coalesce(text, F.lit(""))).cast("long").alias("text_crc32"),
        F.when(text.isNotNull(), F.xxhash64(text)).alias("grp"),
        F.xxhash64(F.lit(11), F.col(id_col), text).alias("key"),
        *([F.struct(*[docs[c] for c in docs.columns]).alias("row")] if carry else []),
    )
    slim = staged(rows.drop("row"))
    n_rows, total = slim.agg(F.count("*"), F.coalesce(F.sum("size"), F.lit(0))).first()
    fair = total / n_shards
    cells = max(1, -(-n_rows // (n_shards * cell_rows)))

    # Units: linked groups, those above their share cut into pieces.
    groups = slim.where("grp IS NOT NULL").groupBy("grp").agg(F.sum("size").alias("grp_size"), F.count("*").alias("members")).where("members > 1")
    groups = staged(groups.select("grp", F.ceil(F.col("grp_size") / max(1.0, piece * fair)).cast("long").alias("pieces")))
    start = F.pmod("key", F.lit(n_shards)).cast("int")
    placed = slim.join(groups, "grp", "left").select(
        "doc_id", "size", "text_crc32", "key", start.alias("start"), *_unit(F.col("grp"), F.col("pieces"), F.col("key"))
    )
    placed = staged(placed)
    hist = staged(placed.where("grp IS NOT NULL").groupBy("grp", "part", "start").agg(F.sum("size").alias("w")).withColumn("shard", F.col("start")))
    for _ in range(rounds):
        votes = hist.groupBy("grp", "part", "shard").agg(F.sum("w").alias("w"))
        best = votes.groupBy("grp", "part").agg(F.max(F.struct("w", F.hash("grp", "part", "shard").alias("tie"), "shard")).alias("m"), F.count("*").alias("k"))
        best = best.where("k > 1").select("grp", "part", F.col("m.shard").alias("to"), F.hash("grp", "part").alias("luck"))
        asked = votes.join(best, ["grp", "part"]).where("shard <> to")
        flow = {(r["shard"], r["to"]): r["w"] for r in asked.groupBy("shard", "to").agg(F.sum("w").alias("w")).collect()}  # at most n_shards squared rows
        if not flow:
            break
        load_now = _loads(hist, "shard", "w", n_shards)  # unlinked documents make way when the shards are levelled
        admit = []
        for j in range(n_shards):
            into = sum(w for (_, t), w in flow.items() if t == j)
            out = sum(w for (f, _), w in flow.items() if f == j)
            room = max(0.0, fill * fair - load_now[j] + out)
            admit.append(min(1.0, room / into) if into else 1.0)
        share = F.element_at(F.array(*[F.lit(a) for a in admit]), F.col("to") + 1)
        granted = best.where(F.pmod("luck", F.lit(1_000_000)) < share * 1_000_000).select("grp", "part", "to")
        hist = staged(hist.join(granted, ["grp", "part"], "left").select("grp", "part", "start", "w", F.coalesce("to", "shard").cast("int").alias("shard")))

    moved = hist.select("grp", "part", "start", F.col("shard").alias("voted"))
    placed = staged(
        placed.join(moved, ["grp", "part", "start"], "left").select(
            "doc_id", "size", "text_crc32", "key", F.col("grp").isNotNull().alias("linked"), F.coalesce("voted", "start").cast("int").alias("shard")
        )
    )
    placed = staged(_level(placed, n_shards, fair, cells))

    cell = F.pmod("key", F.lit(cells)).alias("cell")
    counts = placed.groupBy("shard", cell).agg(F.count("*").alias("n"))
    before = counts.select("shard", "cell", (F.sum("n").over(W.partitionBy("shard").orderBy("cell")) - F.col("n")).alias("offset"))
    order = W.partitionBy("shard", "cell").orderBy(F.col("doc_id").asc_nulls_last(), "key")
    out = placed.select("*", cell).join(before, ["shard", "cell"]).withColumn("slot", F.col("offset") + F.row_number().over(order) - 1)
    columns = ["doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), F.col("shard").cast("int").alias("shard"), "slot", F.lit(None).cast("int").alias("grown_shard")]
    if not carry:
        return out.select(*columns)
    # Equal rows share a key; a running number within it pairs rows with places one to one.
    nth = F.row_number().over(W.partitionBy("key").orderBy("text_crc32"))
    return rows.select("row", "key", nth.alias("nth")).join(out.select(*columns, "key", F.row_number().over(W.partitionBy("key").orderBy("slot", "shard")).alias("nth")), ["key", "nth"]).select(
        "row", "doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard"
    )


def _unit(grp: Column, pieces: Column, key: Column) -> list[Column]:
    return [F.when(pieces.isNotNull(), grp).alias("grp"), F.when(pieces.isNotNull(), F.pmod(F.xxhash64(F.lit(3), key), pieces)).alias("part")]


def _loads(df: DataFrame, shard: str, weight: str, n: int) -> list[float]:
    found = {r[0]: r[1] for r in df.groupBy(shard).agg(F.sum(weight)).collect()}  # n_shards rows at most
    return [float(found.get(j, 0)) for j in range(n)]


def _level(placed: DataFrame, n_shards: int, fair: float, cells: int) -> DataFrame:
    """Moves documents from shards above the mean to those below: unlinked ones first, small ones first.

    Running sums are two-level: sums of cells (shard, linked, size class, hash) first, then inside
    those cells that hold movers, so that no sort sees a whole shard.
    """
    load_now = _loads(placed, "shard", "size", n_shards)
    excess = [max(0.0, x - fair) for x in load_now]
    lacks = [max(0.0, fair - x) for x in load_now]
    if not sum(excess):
        return placed.select("doc_id", "size", "text_crc32", "key", "shard")
    starts = [sum(excess[:j]) for j in range(n_shards)]
    at = lambda values: F.element_at(F.array(*[F.lit(v) for v in values]), F.col("shard") + 1)
    keyed = placed.withColumns({"class": F.floor(F.log2("size")).cast("int"), "cell": F.pmod(F.xxhash64(F.lit(5), "key"), F.lit(cells))})
    line = W.partitionBy("shard").orderBy("linked", "class", "cell")
    sums = keyed.groupBy("shard", "linked", "class", "cell").agg(F.sum("size").alias("s"))
    sums = sums.select("shard", "linked", "class", "cell", (F.sum("s").over(line) - F.col("s")).alias("base")).where(F.col("base") < at(excess))
    inside = W.partitionBy("shard", "linked", "class", "cell").orderBy("size", "key").rowsBetween(W.unboundedPreceding, 0)
    keyed = keyed.join(sums, ["shard", "linked", "class", "cell"], "left")
    idle = keyed.where("base IS NULL").select("doc_id", "size", "text_crc32", "key", "shard")
    busy = keyed.where("base IS NOT NULL").withColumn("mid", F.col("base") + F.sum("size").over(inside) - F.col("size") / 2)
    spot = F.col("mid") + at(starts)
    to, edge = F.lit(None).cast("int"), sum(lacks)
    for j in reversed(range(n_shards)):
        if lacks[j]:
            edge -= lacks[j]
            to = F.coalesce(to, F.when(spot >= edge, F.lit(j)))
    busy = busy.withColumn("shard", F.when(F.col("mid") < at(excess), F.coalesce(to, F.col("shard"))).otherwise(F.col("shard")))
    return idle.unionByName(busy.select("doc_id", "size", "text_crc32", "key", "shard"))


def op6_sharding(spark, sf_dir: str) -> DataFrame:
    return shard_documents(load(spark, sf_dir, "documents"))
