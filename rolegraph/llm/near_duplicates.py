"""MinHash near-dedup with tensored banding, verified on full shingle sets.

Instead of L tables with k minhashes each, two small collections of `side` sketches with k/2 minhashes
are computed, and the table keys are all side x side pairs of one sketch from each: 2 * side * k/2
minhashes serve side squared tables. Texts with equal shingle sets form one class first, found by a
128-bit hash of the set, so copies cost one row each however many there are. Keys are formed only from
sketches that some other class shares. In every bucket the classes first meet one representative, the
one whose sketches most classes share (the text that others are copies of); the best of these pairs are
checked on the full sets, and links are joined to components. That joins most of a group for little
work and decides nothing: in every bucket that then still holds several components, each class outside
its largest one meets all others there, tile by tile, and every pair that the minhashes do not rule out
is checked on the full sets.

Chance to miss: a link of similarity s shares no table with probability 1 - (1 - (1 - s^k')^side)^2,
k' minhashes a sketch. `side` follows from the threshold, so that this is at most MISS there (11 at 0.85,
14 at 0.8); the minhash estimate drops one at the threshold with a chance of about 1e-5. Nothing is
lost to the size of a bucket.

Edge cases: null, empty and wordless texts have no shingles and are alone, as is a row without an id;
one or two words form one shingle; equal rows are copies of each other; a null id loses to any other.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from rolegraph.llm.common import Scratch, Texts, load, map_texts, mixed, require_columns, staged
from rolegraph.llm.components import connected_components


#: Tables of at most this many rows (pairs, or one row of about 120 bytes a class) are broadcast; larger ones are joined by shuffle.
BROADCAST_ROWS = 100_000
#: Largest chance that a pair at the threshold shares no table.
MISS = 0.0001
#: Classes of a tile of the finish: those outside the largest component of a bucket, and those that they meet.
TILE = (1024, 4096)
#: Shingles of the same, for buckets of long texts; both bound what a task holds.
TILE_SHINGLES = (500_000, 2_000_000)
#: Pairs that the finish looks at in one vector step.
STEP_PAIRS = 100_000


def sides(percent: int, each: int) -> int:
    """Fewest sketches a collection at which a pair at the threshold shares no table with a chance of MISS at most."""
    side = 1
    while 1 - (1 - (1 - (percent / 100) ** each) ** side) ** 2 > MISS:
        side += 1
    return side


def shingles(texts: Texts, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Document and hash of every distinct shingle, sorted by both. A shorter text is one shingle."""
    words = texts.words(lower=True)
    h = words.hashes()
    doc = [np.zeros(0, np.int64)]
    made = [np.zeros(0, np.uint64)]
    for w in range(1, width + 1):
        n = len(h) - w + 1
        if n <= 0:
            continue
        at = np.flatnonzero(words.doc[:n] == words.doc[w - 1 :][:n])
        if w < width:
            at = at[words.count[words.doc[at]] == w]
        value = np.full(len(at), w, np.uint64)
        for j in range(w):
            value = mixed(value * np.uint64(0x9E3779B97F4A7C15) + h[at + j])
        doc.append(words.doc[at])
        made.append(value)
    d, s = np.concatenate(doc), np.concatenate(made)
    order = np.lexsort((s, d))
    d, s = d[order], s[order]
    fresh = np.ones(len(d), bool)
    fresh[1:] = (d[1:] != d[:-1]) | (s[1:] != s[:-1])
    return d[fresh], s[fresh]


def class_key(s: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit hashes of each set; order plays no part."""
    one = np.add.reduceat(mixed(s ^ np.uint64(0xA5A5A5A5)), first)
    two = np.bitwise_xor.reduceat(mixed(s + np.uint64(0x51ED27)), first)
    return mixed(one).view(np.int64), mixed(two).view(np.int64)


def signatures(docs: DataFrame, id_col: str, text_col: str, width: int, side: int, each: int, seed: int, carry: list[Column]) -> DataFrame:
    """Adds n_shingles, the class hashes c1 and c2, `sketch` (2 * side longs) and `mins` (16 bits of each minhash)."""
    rng = np.random.Generator(np.random.PCG64(seed))
    mult = rng.integers(1, 2**63, 2 * side * each, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    plus = rng.integers(0, 2**63, 2 * side * each, dtype=np.uint64)

    def kernel():
        def run(texts: Texts) -> dict:
            d, s = shingles(texts, width)
            n = np.bincount(d, minlength=texts.n)
            have = np.flatnonzero(n)
            first = (np.cumsum(n) - n)[have]
            sketch = np.zeros((texts.n, 2 * side), np.uint64)
            mins = np.zeros((texts.n, 2 * side * each), np.uint16)
            c1, c2 = np.zeros(texts.n, np.int64), np.zeros(texts.n, np.int64)
            if len(have):
                c1[have], c2[have] = class_key(s, first)
                for k in range(2 * side * each):
                    x = s * mult[k] + plus[k]
                    low = np.minimum.reduceat(x ^ (x >> np.uint64(29)), first)
                    sketch[have, k // each] = mixed(sketch[have, k // each] * np.uint64(31) + low)
                    mins[have, k] = (mixed(low) >> np.uint64(48)).astype(np.uint16)
            lists = pa.FixedSizeListArray.from_arrays(pa.array(sketch.view(np.int64).ravel()), 2 * side).cast(pa.list_(pa.int64()))
            return {"n_shingles": n, "c1": c1, "c2": c2, "sketch": lists, "mins": pa.array([m.tobytes() for m in mins], pa.binary())}

        return run

    return map_texts(docs, kernel, "n_shingles long, c1 long, c2 long, sketch array<long>, mins binary", carry, text_col)


def shingle_sets(docs: DataFrame, text_col: str, width: int, carry: list[Column]) -> DataFrame:
    def kernel():
        def run(texts: Texts) -> dict:
            d, s = shingles(texts, width)
            n = np.bincount(d, minlength=texts.n)
            have = np.flatnonzero(n)
            c1, c2 = np.zeros(texts.n, np.int64), np.zeros(texts.n, np.int64)
            if len(have):
                c1[have], c2[have] = class_key(s, (np.cumsum(n) - n)[have])
            sets = pa.LargeListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(n)]), pa.int64()), pa.array(s.view(np.int64))).cast(pa.list_(pa.int64()))
            return {"c1": c1, "c2": c2, "members": sets}

        return run

    return map_texts(docs, kernel, "c1 long, c2 long, members array<long>", carry, text_col)


def near_duplicates(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    shingle_words: int = 5,
    percent: int = 80,
    side: int | None = None,
    each: int = 3,
    first_partners: int = 6,
    seed: int = 99,
) -> DataFrame:
    """Per document: doc_id, n_shingles, component_id (least id reachable), kept, and row_key.

    Two texts are linked when 100 * |intersection| >= percent * |union| of their shingle sets.
    row_key = xxhash64(id, text) tells rows of one id apart. side: None takes what the threshold needs.
    first_partners: pairs a class with representatives that are tried before the finish (0: none); the result is the same.
    """
    require_columns(docs, id_col, text_col)
    with Scratch(docs.sparkSession) as area:
        return area.keep(_components_of(docs, id_col, text_col, shingle_words, percent, side or sides(percent, each), each, first_partners, seed))


def _components_of(docs: DataFrame, id_col: str, text_col: str, width: int, percent: int, side: int, each: int, first_partners: int, seed: int) -> DataFrame:
    key = F.xxhash64(F.col(id_col), F.col(text_col))
    rows = staged(signatures(docs, id_col, text_col, width, side, each, seed, [F.col(id_col).alias("doc_id"), key.alias("row_key")]))
    rows = rows.withColumn("cls", F.when(F.col("n_shingles") > 0, F.xxhash64("c1", "c2", "n_shingles")))
    classes = staged(
        rows.where("cls IS NOT NULL")
        .groupBy("cls")
        .agg(F.min(F.struct(F.col("doc_id").isNull().alias("x"), "doc_id", "row_key")).alias("m"), F.first("n_shingles").alias("n"), F.first("sketch").alias("sketch"), F.first("mins").alias("mins"))
        .select("cls", "n", "sketch", "mins", F.col("m.doc_id").alias("least_id"), F.col("m.row_key").alias("row_key"))
    )
    members = staged(_buckets(classes, side))
    active = staged(members.select("cls").distinct())
    n_active = active.count()
    small = lambda df: F.broadcast(df) if n_active <= BROADCAST_ROWS else df  # noqa: E731  tables with a row a class
    named = classes.select("cls", "least_id")
    if n_active:
        signed = staged(classes.join(small(active), "cls", "left_semi").select("cls", "row_key", "sketch", "mins"))
        sets = staged(_sets_of(docs, small(signed.select("cls", "row_key")), key, text_col, width))
        roots = active.select("cls", F.col("cls").alias("root"))
        if first_partners:
            pairs = staged(_best_partners(_estimated(_first_pairs(members, percent), small(signed.select("cls", "mins")), 2 * side * each, percent / 100), first_partners))
            found = staged(_verified(pairs, pairs.count(), sets, percent).where("linked").select("a", "b"))
            roots = _joined(roots, found, small)
        tiles = staged(_residual(members.join(small(roots), "cls"), small(signed.select("cls", "sketch", "mins")), side, each, percent))
        roots = _joined(roots, staged(_tiles_verified(tiles, sets, percent)), small)
        named = staged(named.join(roots, "cls", "left").select("cls", "least_id", F.coalesce("root", "cls").alias("root")))
        least = named.groupBy("root").agg(F.min("least_id").alias("component_id"))
        named = named.join(least, "root").select("cls", "component_id")
    else:
        named = named.select("cls", F.col("least_id").alias("component_id"))
    out = rows.select("doc_id", "row_key", "n_shingles", "cls").join(named, "cls", "left").withColumn("component_id", F.coalesce("component_id", "doc_id"))
    return out.select("doc_id", "n_shingles", "component_id", F.col("doc_id").eqNullSafe(F.col("component_id")).alias("kept"), "row_key")


def _buckets(classes: DataFrame, side: int) -> DataFrame:
    """bucket, cls, n for every table bucket that holds two classes or more; weight: how many classes share its sketches."""
    parts = classes.select("cls", "n", F.posexplode("sketch").alias("pos", "val"))
    common = parts.groupBy("pos", "val").agg(F.count("*").alias("k")).where("k > 1")
    shared = parts.join(common, ["pos", "val"]).groupBy("cls", "n").agg(F.sum("k").alias("weight"), F.collect_list(F.struct("pos", "val")).alias("s"))  # 2 * side at most
    one, two = F.filter("s", lambda x: x["pos"] < side), F.filter("s", lambda x: x["pos"] >= side)
    keys = F.flatten(F.transform(one, lambda x: F.transform(two, lambda y: F.struct(F.xxhash64(x["pos"], y["pos"], x["val"], y["val"]).alias("bucket"), (x["pos"] * 2 * side + y["pos"]).cast("int").alias("tbl")))))
    members = shared.select("cls", "n", "weight", F.inline(keys))
    full = members.groupBy("bucket").agg(F.count("*").alias("k")).where("k > 1").select("bucket")
    return members.join(full, "bucket", "left_semi").select("bucket", "tbl", "cls", "n", "weight")


def _first_pairs(members: DataFrame, percent: int) -> DataFrame:
    """a, b: every class with the representative of each of its buckets, where the sizes allow a link."""
    rank = F.struct((-F.col("weight")).alias("w"), F.xxhash64("cls").alias("l"), "cls", "n")
    chosen = members.groupBy("bucket").agg(F.min(rank).alias("r"))
    return (
        members.join(chosen, "bucket")
        .where((F.col("cls") != F.col("r.cls")) & (F.least("n", "r.n") * 100 >= F.greatest("n", "r.n") * percent))
        .select(F.least("cls", "r.cls").alias("a"), F.greatest("cls", "r.cls").alias("b"))
        .distinct()
    )


def _joined(roots: DataFrame, found: DataFrame, small) -> DataFrame:
    """Roots after the links `found`. Components so far are single nodes: only links between their roots are joined anew."""
    at = lambda c: small(roots.select(F.col("cls").alias(c), F.col("root").alias(f"r{c}")))
    joined = connected_components(found.select("a", "b").join(at("a"), "a").join(at("b"), "b"), "ra", "rb")
    moved = small(joined.select(F.col("node").alias("root"), F.col("root").alias("to")))
    return staged(roots.join(moved, "root", "left").select("cls", F.coalesce("to", "root").alias("root")))


def _floor(n: int, least: float) -> float:
    return n * (least - 4.3 * (least * (1 - least) / n) ** 0.5)


def _residual(held: DataFrame, signed: DataFrame, side: int, each: int, percent: int) -> DataFrame:
    """Every pair of classes of different components in one bucket that sizes and minhashes do not rule out.

    Classes outside the largest component of a bucket (x) meet all others (y). Both are dealt to tiles of
    bounded size, and a pair is given in the first table that it shares. A row is a tile: bucket, tile, its
    `classes` that have pairs, and the pairs as places i, j in them, so rows do not grow with pairs.
    """
    n = 2 * side * each
    floor = _floor(n, percent / 100)
    parts = held.groupBy("bucket", "root").agg(F.count("*").alias("k"), F.sum("n").alias("v"))
    tops = parts.groupBy("bucket").agg(F.sum("k").alias("g"), F.sum("v").alias("v"), F.max(F.struct("k", "root", "v")).alias("m")).where("m.k < g")
    tiles = lambda k, v, side: F.ceil(F.greatest(k / TILE[side], v / TILE_SHINGLES[side]))
    tops = tops.select("bucket", F.col("m.root").alias("main"), tiles(F.col("g") - F.col("m.k"), F.col("v") - F.col("m.v"), 0).alias("p"), tiles(F.col("g"), F.col("v"), 1).alias("q"))
    rows = held.join(tops, "bucket").withColumn("minor", F.col("root") != F.col("main"))
    spread = lambda c: F.sequence(F.lit(0).cast("long"), F.col(c) - 1)
    mine = lambda c: F.pmod(F.xxhash64("cls", F.lit(7)), F.col(c))
    as_x = F.transform(spread("q"), lambda j: F.struct((mine("p") * F.col("q") + j).alias("tile"), F.lit(True).alias("x")))
    as_y = F.transform(spread("p"), lambda i: F.struct((i * F.col("q") + mine("q")).alias("tile"), F.lit(False).alias("x")))
    dealt = rows.select("bucket", "tbl", "cls", "n", "root", "minor", F.inline(F.when(F.col("minor"), F.concat(as_x, as_y)).otherwise(as_y)))
    dealt = dealt.join(signed.withColumn("sketch", F.transform("sketch", lambda v: F.shiftright(v, 32).cast("int"))), "cls")
    dealt = dealt.repartition("bucket", "tile").sortWithinPartitions("bucket", "tile")

    def pairs_of(t: pa.Table) -> pa.RecordBatch:
        col = lambda c: t.column(c).combine_chunks().to_numpy(zero_copy_only=False)
        bucket, tile, cls, size, root, minor, is_x, tbl = (col(c) for c in ("bucket", "tile", "cls", "n", "root", "minor", "x", "tbl"))
        sketch = t.column("sketch").combine_chunks().flatten().to_numpy().reshape(-1, 2 * side)
        low = np.frombuffer(b"".join(t.column("mins").to_pylist()), np.uint16).reshape(-1, n)
        fresh = np.flatnonzero(np.concatenate([[True], (bucket[1:] != bucket[:-1]) | (tile[1:] != tile[:-1])]))
        end = np.append(fresh[1:], len(bucket))
        group = np.repeat(np.arange(len(fresh)), end - fresh)
        x = np.flatnonzero(is_x)
        y = np.flatnonzero(~is_x)
        first, last = np.searchsorted(group[y], group[x], "left"), np.searchsorted(group[y], group[x], "right")
        total = np.cumsum(last - first)
        out, at = [], 0
        while at < len(x):
            to = max(at + 1, int(np.searchsorted(total, (total[at - 1] if at else 0) + STEP_PAIRS, "right")))
            many = (last - first)[at:to]
            i = np.repeat(x[at:to], many)
            j = y[np.arange(len(i)) - np.repeat(np.cumsum(many) - many, many) + np.repeat(first[at:to], many)]
            ok = (root[i] != root[j]) & (~minor[j] | (cls[i] < cls[j])) & (np.minimum(size[i], size[j]) * 100 >= np.maximum(size[i], size[j]) * percent)
            i, j = i[ok], j[ok]
            agree = sketch[i] == sketch[j]
            ok = agree[:, :side].argmax(axis=1) * 2 * side + agree[:, side:].argmax(axis=1) + side == tbl[i]
            i, j = i[ok], j[ok]
            ok = (low[i] == low[j]).sum(axis=1) >= floor
            i, j = i[ok], j[ok]
            out.append((i, j))
            at = to
        i, j = (np.concatenate([o[k] for o in out] or [np.zeros(0, np.int64)]) for k in (0, 1))
        made = {"bucket": [], "tile": [], "classes": [], "i": [], "j": []}
        bounds = np.searchsorted(group[i], np.arange(len(fresh) + 1))
        for k in np.flatnonzero(np.diff(bounds)):
            ends = cls[np.stack([i[bounds[k] : bounds[k + 1]], j[bounds[k] : bounds[k + 1]]])]
            names, place = np.unique(ends, return_inverse=True)
            place = place.reshape(2, -1).astype(np.int32)
            for c, v in zip(made, (bucket[fresh[k]], tile[fresh[k]], names, place[0], place[1]), strict=True):
                made[c].append(v)
        kinds = (pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int32()), pa.list_(pa.int32()))
        return pa.RecordBatch.from_arrays([pa.array(v, kind) for v, kind in zip(made.values(), kinds, strict=True)], names=list(made))

    return dealt.mapInArrow(_tile_by_tile(pairs_of), "bucket long, tile long, classes array<long>, i array<int>, j array<int>")


def _tile_by_tile(f):
    """A kernel over sorted rows that hands f whole tiles only, several at once."""

    def run(batches):
        left = None
        for batch in batches:
            if not batch.num_rows:
                continue
            t = pa.Table.from_batches([batch])
            t = t if left is None else pa.concat_tables([left, t])
            same = np.ones(t.num_rows, bool)
            for c in ("bucket", "tile"):
                same &= t.column(c).to_numpy() == t.column(c)[-1].as_py()
            cut = int(same.argmax())  # the last tile may go on in the next batch
            if cut:
                yield f(t.slice(0, cut))
            left = t.slice(cut)
        if left is not None:
            yield f(left)

    return run


def _tiles_verified(tiles: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """a, b: links among the pairs of tiles, checked on the full sets; of each tile as many as join its classes up."""
    nothing = lambda kind: F.lit(None).cast(kind)
    pairs = tiles.select("bucket", "tile", F.lit(-1).alias("at"), F.lit(0).cast("long").alias("cls"), "i", "j", nothing("array<long>").alias("members"))
    one = tiles.select("bucket", "tile", F.posexplode("classes").alias("at", "cls")).join(sets, "cls")
    one = one.select("bucket", "tile", "at", "cls", nothing("array<int>").alias("i"), nothing("array<int>").alias("j"), "members")
    rows = pairs.unionByName(one).repartition("bucket", "tile").sortWithinPartitions("bucket", "tile", "at")

    def links_of(t: pa.Table) -> pa.RecordBatch:
        t = t.combine_chunks()
        at, cls = t.column("at").to_numpy(), t.column("cls").to_numpy()
        begin = np.flatnonzero(at < 0)
        out = []
        for k, end in zip(begin, np.append(begin[1:], len(at)), strict=True):
            i, j = (t.column(c)[int(k)].values.to_numpy() for c in ("i", "j"))
            part = t.column("members").slice(k + 1, end - k - 1).combine_chunks()
            size = part.value_lengths().to_numpy().astype(np.int64)
            first = np.cumsum(size) - size
            _, token = np.unique(part.flatten().to_numpy(), return_inverse=True)
            mark = np.zeros(len(token) and int(token.max()) + 1, bool)
            order = np.argsort(i, kind="stable")
            i, j = i[order], j[order]
            root = list(range(len(size)))

            def find(v: int) -> int:
                while root[v] != v:  # noqa: B023
                    root[v] = root[root[v]]  # noqa: B023
                    v = root[v]  # noqa: B023
                return v

            for lo, hi in zip(*(lambda f: (f, np.append(f[1:], len(i))))(np.flatnonzero(np.diff(i, prepend=-1))), strict=True):
                x, ys = int(i[lo]), j[lo:hi]
                own = token[first[x] : first[x] + size[x]]
                mark[own] = True
                n = size[ys]
                start = np.cumsum(n) - n
                both = np.add.reduceat(mark[token[np.arange(n.sum()) + np.repeat(first[ys] - start, n)]], start, dtype=np.int64)
                mark[own] = False
                for y in ys[both * 100 >= (size[x] + n - both) * percent].tolist():
                    u, v = find(x), find(y)
                    if u != v:
                        root[u] = v
                        out.append((cls[k + 1 + x], cls[k + 1 + y]))
        ends = np.array(out, np.int64).reshape(-1, 2)
        return pa.RecordBatch.from_arrays([pa.array(ends[:, 0]), pa.array(ends[:, 1])], names=["a", "b"])

    return rows.mapInArrow(_tile_by_tile(links_of), "a long, b long")


def _estimated(pairs: DataFrame, mins: DataFrame, n: int, least: float) -> DataFrame:
    """Pairs with the number of minhashes they agree in, where it does not rule the similarity out."""
    floor = _floor(n, least)

    def run(batches):
        for batch in batches:
            x, y = (np.frombuffer(b"".join(batch.column(k).to_pylist()), np.uint16).reshape(-1, n) for k in (2, 3))
            same = (x == y).sum(axis=1)
            keep = np.flatnonzero(same >= floor)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(keep)), batch.column(1).take(pa.array(keep)), pa.array(same[keep].astype(np.int64))], names=["a", "b", "same"])

    one, two = mins.select(F.col("cls").alias("a"), F.col("mins").alias("x")), mins.select(F.col("cls").alias("b"), F.col("mins").alias("y"))
    return pairs.join(one, "a").join(two, "b").select("a", "b", "x", "y").mapInArrow(run, "a long, b long, same long")


def _best_partners(pairs: DataFrame, partners: int) -> DataFrame:
    """For each class its `partners` most similar pairs; a pair stays if either side names it."""
    both = pairs.select(F.col("a").alias("c"), "a", "b", "same").unionByName(pairs.select(F.col("b").alias("c"), "a", "b", "same"))
    rank = F.row_number().over(W.partitionBy("c").orderBy(F.col("same").desc(), F.xxhash64("a", "b")))
    return both.withColumn("r", rank).where(F.col("r") <= partners).select("a", "b").distinct()


def _sets_of(docs: DataFrame, wanted: DataFrame, key: Column, text_col: str, width: int) -> DataFrame:
    """Full sets of classes (cls, row_key), from the one row that stands for each."""
    texts = docs.select(key.alias("row_key"), F.col(text_col).alias("__set_text")).join(wanted, "row_key")
    made = shingle_sets(texts, "__set_text", width, [F.col("cls")])
    return made.select("cls", "members").dropDuplicates(["cls"])


def _verified(pairs: DataFrame, n_pairs: int, sets: DataFrame, percent: int) -> DataFrame:
    """a, b, linked. A few pairs go to the sets, so that only the sets of pairs are shuffled."""
    one = sets.select(F.col("cls").alias("a"), F.col("members").alias("ma"))
    two = sets.select(F.col("cls").alias("b"), F.col("members").alias("mb"))
    if n_pairs <= BROADCAST_ROWS:
        joined = one.join(F.broadcast(pairs), "a").join(two.join(F.broadcast(pairs), "b"), ["a", "b"])
    else:
        joined = pairs.join(one, "a").join(two, "b")
    both = F.size(F.array_intersect("ma", "mb"))
    return joined.select("a", "b", both.alias("both"), (F.size("ma") + F.size("mb")).alias("sum")).select(
        "a", "b", (F.col("both") * 100 >= (F.col("sum") - F.col("both")) * percent).alias("linked")
    )


def op2_near_duplicates(spark, sf_dir: str) -> DataFrame:
    found = near_duplicates(load(spark, sf_dir, "documents"), shingle_words=3, percent=85)
    return found.drop("row_key")


ORACLE = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(COALESCE(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) = 0 THEN CAST([] AS VARCHAR[]) WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
    ELSE list_transform(range(1, len(w) - 1), lambda i: array_to_string(w[i:i + 2], ' ')) END) AS g FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
c AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS k FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL),
l AS (SELECT x, y FROM c JOIN n nx ON nx.doc_id = x JOIN n ny ON ny.doc_id = y WHERE 100 * k >= 85 * (nx.n + ny.n - k)),
e AS (SELECT x, y FROM l UNION ALL SELECT y, x FROM l),
r AS (SELECT doc_id, doc_id AS root FROM documents UNION SELECT e.y, r.root FROM r JOIN e ON e.x = r.doc_id),
m AS (SELECT doc_id, min(root) AS component_id FROM r GROUP BY doc_id)
SELECT d.doc_id, COALESCE(n.n, 0) AS n_shingles, m.component_id, d.doc_id = m.component_id AS kept
FROM documents d JOIN m ON m.doc_id = d.doc_id LEFT JOIN n ON n.doc_id = d.doc_id
"""
