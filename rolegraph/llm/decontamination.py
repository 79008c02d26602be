"""Benchmark decontamination by greedy string tiling.

Words are lower-cased. A document and a benchmark item meet when they share a run of `min_tile` words (or
a whole shorter item). Each such pair is tiled: the longest common run of words not yet covered is marked
in both, again and again, until none of `min_tile` words is left. Whether a run of some length is left is
seen from Karp-Rabin hashes, and the longest length from a binary search, as a longer common run holds
all shorter ones. The part of the item's words under tiles is its coverage, whatever the order the tiles
have in the document; from `threshold` on the document is contaminated.

Seeds of the benchmark are broadcast while its texts are within a checked bound; beyond it seeds are
joined by shuffle: distinct texts only, items in bounded blocks, seeds that very many texts hold dealt
into parts. Both ways tile the same pairs and give the same result.

Edge cases: null and empty texts are clean; null and wordless items match nothing; items of fewer words
than min_tile are looked for as a whole run; ties of length go to the earlier place in the item, then in
the document; each row of the benchmark counts, whether its id is null, repeated or its text repeated;
of equally covered items the least id is named, a null id last; an empty benchmark leaves every document
clean. Only the named columns are read, so others cannot clash.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolegraph.llm.common import WORD_PATTERN, Texts, _parse, chunks, load, map_texts, require_columns, rolling, staged

SCHEMA = "item_id long, coverage double, n_items long, kept boolean"
BASE = 0x9E3779B97F4A7C15
#: Shuffle way: texts of one seed, and items of one text, that a task gets at most on average.
SEED_ROWS, ITEM_ROWS = 50_000, 4_096


def runs(ids: np.ndarray, free: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """First words and hashes of the runs of `width` free words."""
    if len(ids) < width:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    blocked = np.concatenate([[0], np.cumsum(~free)])
    at = np.flatnonzero(blocked[width:] == blocked[:-width])
    return at, rolling(ids, width, BASE)[at]


def under(hit: np.ndarray, width: int, n: int) -> np.ndarray:
    """Words under the runs of `width` words that begin where `hit` is true."""
    edge = np.zeros(n + 1, np.int64)
    at = np.flatnonzero(hit)
    np.add.at(edge, at, 1)
    np.add.at(edge, at + width, -1)
    return np.cumsum(edge[:-1]) > 0


def longest(free: np.ndarray) -> int:
    edge = np.flatnonzero(np.diff(np.concatenate([[0], free.astype(np.int8), [0]])))
    return int((edge[1::2] - edge[::2]).max(initial=0))


def tile(item: np.ndarray, doc: np.ndarray, min_tile: int) -> int:
    """Words of `item` under tiles of at least min_tile words shared with `doc` (arrays of word hashes)."""
    if min(len(item), len(doc)) < max(1, min_tile):
        return 0
    ours, theirs = rolling(item, min_tile, BASE), rolling(doc, min_tile, BASE)
    free_item = under(np.isin(ours, theirs), min_tile, len(item))
    free_doc = under(np.isin(theirs, ours), min_tile, len(doc))
    if not free_item.any():
        return 0
    # Only words of common runs can be tiled; of the others one stays behind each run to keep runs apart.
    near = free_doc.copy()
    near[1:] |= free_doc[:-1]
    doc, free_doc = doc[near], free_doc[near]
    able = free_item.copy()

    def common(width: int) -> tuple | None:
        a, ha = runs(item, free_item, width)
        b, hb = runs(doc, free_doc, width)
        found = np.isin(ha, hb)
        return (a[found], ha[found], b, hb) if found.any() else None

    length = min(longest(free_item), longest(free_doc))
    while length >= min_tile:
        here = common(length)
        if here is None:
            low, high = min_tile - 1, length  # a common run of `low` words exists or low is too short; none of `high`
            while high - low > 1:
                middle = (low + high) // 2
                found = common(middle)
                low, high, here = (middle, high, found) if found else (low, middle, here)
            if here is None:
                break
            length = low
        a, ha, b, hb = here
        order = np.argsort(hb, kind="stable")
        places, keys = b[order], hb[order]
        cursor: dict[int, int] = {}
        for p, h in zip(a.tolist(), ha, strict=True):
            if not free_item[p : p + length].all():
                continue
            key = int(h)
            k = cursor.get(key)
            k = int(np.searchsorted(keys, h)) if k is None else k
            while k < len(keys) and keys[k] == h and not free_doc[places[k] : places[k] + length].all():
                k += 1  # a place once covered stays so
            cursor[key] = k
            if k < len(keys) and keys[k] == h:
                free_item[p : p + length] = free_doc[places[k] : places[k] + length] = False
        length -= 1
    return int((able & ~free_item).sum())


class Bench:
    """Word hashes of the items, and the (item, place) of each of their seeds."""

    def __init__(self, items: list[tuple[int | None, str | None]], min_tile: int):
        texts = Texts(pa.array([t or "" for _, t in items], pa.large_string()))
        words = texts.words(lower=True)
        h = words.hashes()
        self.ids = [i for i, _ in items]
        self.rank = np.empty(len(items), np.int64)
        self.rank[sorted(range(len(items)), key=lambda k: (self.ids[k] is None, self.ids[k] or 0))] = np.arange(len(items))
        self.words = [h[words.first[k] : words.first[k + 1]] for k in range(len(items))]
        self.size = words.count
        self.seeds = {}
        for width in range(1, min_tile + 1):
            at, seed = seeds_of(words, h, width, min_tile)
            if len(at):
                order = np.argsort(seed, kind="stable")
                at, seed = at[order], seed[order]
                item = words.doc[at]
                self.seeds[width] = (seed, item, at - words.first[item])

    def pairs(self, words, h: np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """Each text that shares a seed with items: the text, those items, and words of them that may be covered at most."""
        met = []
        for width, (seed, _, _) in self.seeds.items():
            at, own = seeds_of(words, h, width, 0)
            lo = np.searchsorted(seed, own)
            ok = seed[np.minimum(lo, len(seed) - 1)] == own
            if ok.any():
                doc, lo = words.doc[at[ok]], lo[ok]
                key = np.unique(np.column_stack([doc, np.full(len(doc), width), lo]), axis=0)
                met.append(key)
        if not met:
            return
        met = np.concatenate(met)
        met = met[np.argsort(met[:, 0], kind="stable")]
        begin = np.flatnonzero(np.diff(met[:, 0], prepend=-1))
        for x, y in zip(begin, np.append(begin[1:], len(met)), strict=True):
            most = np.zeros(len(self.words), np.int64)
            for width in np.unique(met[x:y, 1]).tolist():
                seed, item, place = self.seeds[width]
                lo = met[x:y, 2][met[x:y, 1] == width]
                n = np.searchsorted(seed, seed[lo], "right") - lo
                k = np.arange(n.sum()) + np.repeat(lo - (np.cumsum(n) - n), n)
                order = np.lexsort((place[k], item[k]))
                i, q = item[k][order], place[k][order]
                fresh = np.ones(len(i), bool)
                fresh[1:] = (i[1:] != i[:-1]) | (q[1:] != q[:-1])
                i, q = i[fresh], q[fresh]
                room = np.full(len(i), width)
                same = i[1:] == i[:-1]
                room[:-1][same] = np.minimum(width, np.diff(q)[same])
                most += np.bincount(i, room, len(most)).astype(np.int64)
            items = np.flatnonzero(most)
            yield int(met[x, 0]), items, most[items]


def seeds_of(words, h: np.ndarray, width: int, least: int) -> tuple[np.ndarray, np.ndarray]:
    """First words and hashes of the runs of `width` words; with a width below `least`, of whole texts only."""
    n = len(h) - width + 1
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    at = np.flatnonzero(words.doc[:n] == words.doc[width - 1 :][:n])
    if width < least:
        at = at[words.count[words.doc[at]] == width]
    return at, rolling(h, width, BASE)[at]


def best_items(bench: Bench, texts: Texts, min_tile: int, threshold: float) -> Iterator[tuple[int, int, float, int]]:
    """(text, best item, its coverage, items at the threshold) of each text that shares a seed with some item.

    Items go by what they may be covered at most; those that can neither win nor reach the threshold are not tiled.
    """
    words = texts.words(lower=True)
    h = words.hashes()
    for d, items, most in bench.pairs(words, h):
        doc = h[words.first[d] : words.first[d + 1]]
        limit = most / bench.size[items]
        best, top, over = (0.0, 0, -1), 0.0, 0
        for k in np.lexsort((bench.rank[items], -limit)).tolist():
            if limit[k] < top and limit[k] < threshold:
                break
            i = int(items[k])
            width = min(min_tile, int(bench.size[i]))
            share = (width if most[k] == width else tile(bench.words[i], doc, width)) / int(bench.size[i])
            over += share >= threshold
            if (share, -int(bench.rank[i])) > best[:2] or best[2] < 0:
                best = (share, -int(bench.rank[i]), i)
            top = best[0]
        yield d, best[2], best[0], over


def decontaminate(
    docs: DataFrame,
    benchmark: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    item_col: str = "item_id",
    item_text_col: str = "text",
    min_tile: int = 4,
    threshold: float = 0.6,
    broadcast_bytes: int = 16 << 20,
    carry: list | None = None,
) -> DataFrame:
    """Per document: doc_id, item_id and coverage of the best covered item, n_items at the threshold, kept."""
    require_columns(docs, id_col, text_col)
    require_columns(benchmark, item_col, item_text_col)
    items = benchmark.select(F.col(item_col).cast("long").alias("i"), F.col(item_text_col).cast("string").alias("t"))
    size = items.agg(F.coalesce(F.sum(F.coalesce(F.octet_length("t"), F.lit(0)) + 8), F.lit(0))).first()[0]
    keep = carry or [F.col(id_col).alias("doc_id")]
    if size > broadcast_bytes:
        return _by_shuffle(docs, items, keep, text_col, min_tile, threshold)
    listed = docs.sparkSession.sparkContext.broadcast([tuple(r) for r in items.orderBy("i", "t").collect()])  # at most broadcast_bytes

    def kernel():
        bench = Bench(listed.value, min_tile)

        def run(texts: Texts) -> dict:
            best, cover, n_items = [None] * texts.n, np.zeros(texts.n), np.zeros(texts.n, np.int64)
            for d, i, share, over in best_items(bench, texts, min_tile, threshold):
                best[d], cover[d], n_items[d] = bench.ids[i], share, over
            return {"item_id": pa.array(best, pa.int64()), "coverage": cover, "n_items": n_items, "kept": n_items == 0}

        return run

    return map_texts(docs, kernel, SCHEMA, keep, text_col)


def seed_rows(df: DataFrame, names: list[str], widths: list[int], least: int) -> DataFrame:
    """One row for each distinct seed of each text `t`: the named columns, its width and the seed."""
    schema = ", ".join(f"{n} {t}" for n, t in df.select(*names).dtypes) + ", width int, seed long"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, texts in chunks(batch, "t"):
                words = texts.words(lower=True)
                h = words.hashes()
                for width in widths:
                    at, seed = seeds_of(words, h, width, least)
                    pairs = np.unique(np.column_stack([words.doc[at], seed.view(np.int64)]), axis=0)
                    row = pa.array(pairs[:, 0])
                    yield pa.RecordBatch.from_arrays(
                        [part.column(part.schema.get_field_index(n)).take(row) for n in names] + [pa.array(np.full(len(pairs), width, np.int32)), pa.array(pairs[:, 1])],
                        names=[*names, "width", "seed"],
                    )

    return df.select(*names, "t").mapInArrow(run, schema)


def _by_shuffle(docs: DataFrame, items: DataFrame, keep: list, text_col: str, min_tile: int, threshold: float) -> DataFrame:
    """The same for a benchmark of any size. Rows of the benchmark are told apart by a number of their own."""
    items = staged(items.where(F.regexp_count("t", F.lit(WORD_PATTERN)) > 0).withColumn("num", F.monotonically_increasing_id()))
    text = F.col(text_col).cast("string")
    rows = docs.select(F.struct(*keep).alias("row"), text.alias("t"), F.xxhash64(text).alias("k1"), F.xxhash64(F.lit(1), text).alias("k2"))
    texts = rows.where("t IS NOT NULL").select("k1", "k2", "t").dropDuplicates(["k1", "k2"])
    width = F.least(F.lit(min_tile), F.regexp_count("t", F.lit(WORD_PATTERN)))
    widths = sorted(r[0] for r in items.select(width).distinct().collect())  # at most min_tile rows
    wanted = staged(seed_rows(items, ["num"], list(range(1, min_tile + 1)), min_tile))
    on = ["width", "seed"]
    held = staged(seed_rows(texts, ["k1", "k2"], widths, 0).join(wanted.select(*on).distinct(), on, "left_semi"))
    parts = held.groupBy(*on).agg(F.ceil(F.count("*") / SEED_ROWS).cast("int").alias("parts")).where("parts > 1")
    mine = held.join(parts, on, "left").withColumn("part", F.pmod(F.col("k1"), F.coalesce("parts", F.lit(1))))
    theirs = wanted.join(parts, on, "left").withColumn("part", F.explode(F.sequence(F.lit(0), F.coalesce("parts", F.lit(1)) - 1)))
    pairs = staged(mine.select("k1", "k2", "part", *on).join(theirs.select("num", "part", *on), [*on, "part"]).select("k1", "k2", "num").distinct())
    blocks = pairs.groupBy("k1", "k2").agg(F.ceil(F.count("*") / ITEM_ROWS).cast("int").alias("blocks"))
    # A text stands before its items; a block of them is read in one sweep.
    nothing = F.lit(None).cast("long")
    heads = texts.join(blocks, ["k1", "k2"]).select("k1", "k2", F.explode(F.sequence(F.lit(0).cast("long"), (F.col("blocks") - 1).cast("long"))).alias("block"), F.lit(0).alias("kind"), nothing.alias("i"), "t")
    tails = pairs.join(blocks, ["k1", "k2"]).join(items, "num").select("k1", "k2", F.pmod("num", F.col("blocks")).cast("long").alias("block"), F.lit(1).alias("kind"), "i", "t")
    line = heads.unionByName(tails).repartition("k1", "k2", "block").sortWithinPartitions("k1", "k2", "block", "kind")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        doc = None
        for batch in batches:
            made = []
            for k1, k2, kind, i, t in zip(*(batch.column(c).to_pylist() for c in ("k1", "k2", "kind", "i", "t")), strict=True):
                if kind == 0:
                    one = Texts(pa.array([t], pa.large_string()))
                    doc = one.words(lower=True).hashes()
                    continue
                x = Texts(pa.array([t], pa.large_string())).words(lower=True).hashes()
                made.append((k1, k2, i, tile(x, doc, min(min_tile, len(x))) / len(x)))
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.float64()]
            yield pa.RecordBatch.from_arrays([pa.array([m[j] for m in made], kinds[j]) for j in range(4)], names=["k1", "k2", "i", "share"])

    told = line.select("k1", "k2", "kind", "i", "t").mapInArrow(run, "k1 long, k2 long, i long, share double")
    order = F.struct((-F.col("share")).alias("lost"), F.col("i").isNull().alias("unnamed"), "i")
    told = staged(told.groupBy("k1", "k2").agg(F.min(order).alias("m"), F.count(F.when(F.col("share") >= threshold, 1)).alias("n")))
    return rows.drop("t").join(told, ["k1", "k2"], "left").select(
        "row.*",
        F.col("m.i").alias("item_id"),
        F.coalesce(-F.col("m.lost"), F.lit(0.0)).alias("coverage"),
        F.coalesce("n", F.lit(0).cast("long")).alias("n_items"),
        (F.coalesce("n", F.lit(0)) == 0).alias("kept"),
    )


def op7_decontamination(spark, sf_dir: str) -> DataFrame:
    return decontaminate(load(spark, sf_dir, "documents"), load(spark, sf_dir, "benchmark"))
