"""Plain versions of operators, without their tricks, for small tables of Python rows."""

import collections
import math
import re

import duckdb
import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from rolegraph.llm import language, mixing

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOW = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})


def words(text, lower=True):
    return WORD.findall((text or "").translate(LOW) if lower else text or "")


def shingle_set(text, width):
    w = words(text)
    return {tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else {tuple(w)} if w else set()


def components(texts, width, percent):
    """Position -> positions of its component, from all pairs of sets."""
    sets = [shingle_set(t, width) for t in texts]
    root = list(range(len(texts)))

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    for a in range(len(texts)):
        for b in range(a):
            if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
                root[find(a)] = find(b)
    groups = collections.defaultdict(list)
    for k in range(len(texts)):
        groups[find(k)].append(k)
    return [groups[find(k)] for k in range(len(texts))]


def tiles(item, doc, least):
    """Greedy tiling by looking at all pairs of places: longest first, then the earliest place in the item, then in the document."""
    gone_i, gone_d = set(), set()
    while True:
        best = (0, 0, 0)
        for p in range(len(item)):
            for q in range(len(doc)):
                n = 0
                while p + n < len(item) and q + n < len(doc) and item[p + n] == doc[q + n] and p + n not in gone_i and q + n not in gone_d:
                    n += 1
                best = max(best, (n, -p, -q))
        n, p, q = best[0], -best[1], -best[2]
        if n < max(1, least):
            return len(gone_i)
        gone_i |= set(range(p, p + n))
        gone_d |= set(range(q, q + n))


def bundle(text, dim=512, seed=2024):
    """Sum of the bound vectors of all letter trigrams, one by one."""
    v = language.letter_vectors(dim, seed).astype(float)
    kinds = [0]
    for ch in text or "":
        low = ord(ch.lower()[0])
        kind = 0 if not ch.isalpha() else low - 96 if 97 <= low <= 122 else 27 + (low if ord(ch) < 0x10000 else ord(ch)) % language.OTHERS
        if kind or kinds[-1]:
            kinds.append(kind)
    if kinds[-1]:
        kinds.append(0)
    if len(kinds) < 3:
        return None
    a, b, c = (np.array(kinds[k : len(kinds) - 2 + k]) for k in range(3))
    return (np.roll(v, 2, axis=1)[a] * np.roll(v, 1, axis=1)[b] * v[c]).sum(axis=0)


def languages(rows, held_out):
    """(language, cosine) of each (text, lang) row, prototypes from rows that are not held out."""
    unit = lambda x: x / max(1e-9, np.linalg.norm(x))
    vectors = [bundle(t) for t, _ in rows]
    sums = {}
    for v, (_, lang), out in zip(vectors, rows, held_out, strict=True):
        if v is not None and lang is not None and not out:
            sums[lang] = sums.get(lang, 0) + unit(v)
    names = sorted(sums)
    told = []
    for v in vectors:
        scores = [] if v is None else [float(unit(sums[x]) @ unit(v)) for x in names]
        told.append((names[int(np.argmax(scores))], min(1.0, max(0.0, max(scores)))) if scores else ("und", 0.0))
    return told


def mixed(rows):
    """taken of each (doc_id, text, source) row, by the SQL of the operator on a table of them."""
    con = duckdb.connect()
    con.register("frame", pd.DataFrame([(i, t, s) for i, t, s in rows], columns=["doc_id", "text", "source"]).astype({"doc_id": "Int64"}))
    con.execute("CREATE VIEW documents AS SELECT doc_id, text, source FROM frame")
    return {(r[0], r[1]): r[4] for r in con.execute(mixing.ORACLE).fetchall()}


def shards(spark, rows, n=8, rounds=4, fill=0.95, piece=0.25):
    """(doc_id, size, shard, slot) of (doc_id, text) rows, one document and one vote at a time; only hashes come from Spark."""
    df = spark.createDataFrame([(k, i, t) for k, (i, t) in enumerate(rows)], "n long, doc_id long, text string")
    keys = {r["n"]: (r["key"], r["grp"], r["h"]) for r in df.select("n", F.xxhash64(F.lit(11), "doc_id", "text").alias("key"), F.xxhash64("text").alias("grp")).withColumn("h", F.xxhash64(F.lit(3), "key")).collect()}
    size = [len((t or "").encode()) + 1 for _, t in rows]
    fair = sum(size) / n
    groups = collections.defaultdict(list)
    for k, (_, t) in enumerate(rows):
        if t is not None:
            groups[keys[k][1]].append(k)
    unit = {}
    for g, held in groups.items():
        if len(held) > 1:
            pieces = math.ceil(sum(size[k] for k in held) / max(1.0, piece * fair))
            unit |= {k: (g, keys[k][2] % pieces) for k in held}
    parts = sorted(set(unit.values()))
    luck, tie = {}, {}
    if parts:
        table = spark.createDataFrame([(g, p, s) for g, p in parts for s in range(n)], "g long, p long, s int")
        for r in table.select("*", F.hash("g", "p", "s").alias("tie"), F.hash("g", "p").alias("luck")).collect():
            tie[r["g"], r["p"], r["s"]], luck[r["g"], r["p"]] = r["tie"], r["luck"]
    shard = [keys[k][0] % n for k in range(len(rows))]
    for _ in range(rounds):
        votes = collections.defaultdict(collections.Counter)
        for k, u in unit.items():
            votes[u][shard[k]] += size[k]
        to = {u: max(v, key=lambda s: (v[s], tie[(*u, s)], s)) for u, v in votes.items() if len(v) > 1}
        if not to:
            break
        into, out, load = [0] * n, [0] * n, [0] * n
        for u, v in votes.items():
            for s, w in v.items():
                load[s] += w
                if u in to and s != to[u]:
                    into[to[u]] += w
                    out[s] += w
        admit = [min(1.0, max(0.0, fill * fair - load[j] + out[j]) / into[j]) if into[j] else 1.0 for j in range(n)]
        for k, u in unit.items():
            if u in to and luck[u] % 1_000_000 < admit[to[u]] * 1_000_000:
                shard[k] = to[u]
    load = [0] * n
    for k, s in enumerate(shard):
        load[s] += size[k]
    excess, lacks = [max(0.0, x - fair) for x in load], [max(0.0, fair - x) for x in load]
    moved = list(shard)
    for s in range(n):
        line = sorted((k for k in range(len(rows)) if shard[k] == s), key=lambda k: (k in unit, int(math.log2(size[k])), size[k], keys[k][0]))
        done = 0
        for k in line:
            middle = done + size[k] / 2
            done += size[k]
            if middle < excess[s]:
                spot = middle + sum(excess[:s])
                edges = [(sum(lacks[:j]), j) for j in range(n) if lacks[j]]
                moved[k] = max((j for e, j in edges if spot >= e), default=s)
    out = []
    for s in range(n):
        line = sorted((k for k in range(len(rows)) if moved[k] == s), key=lambda k: (rows[k][0] is None, rows[k][0] or 0, keys[k][0]))
        out += [(rows[k][0], size[k], s, slot) for slot, k in enumerate(line)]
    return out
