"""Substring dedup: every window of `width` words is hashed, and words under repeated windows go.

Documents are dealt into groups by a hash of their key. A group rolls a Rabin-Karp hash over all its
windows (64 + 16 bits), keeps one entry for each distinct window and sends the entries, packed in arrays,
to buckets by hash range; a window seen twice inside the group travels as such, so a window that fills a
third of the corpus is one entry a group. A bucket sorts its entries, marks those met twice, and answers
each group with one bit an entry. The group then rolls the same hashes again, reads the bits, merges
repeated windows into maximal intervals and cuts them. Window hashes are thus shuffled once and never
joined back row by row.

Every group writes to every bucket, so messages are groups times buckets. Both therefore grow with the
square root of the input: the text of a group and the entries of a bucket are chosen so that a message
holds `message_windows` entries on average at any size. Messages are then in proportion to the input (an
entry is 10 bytes, a message has about 60 besides), and what a task holds grows with the root: a group has
0.8 MB of text at 0.5 GB, 7 MB at 30 GB and 390 MB at 100 TB.

Edge cases: null is an empty text; texts under `width` words have no window and stay whole; equal
rows are each other's repeats and both lose their windows; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolegraph.llm.common import Texts, chunks, load, mixed, require_columns, rolling, text_bytes

#: Bytes of text a word, roughly; only the numbers of groups and buckets depend on it.
WORD_BYTES = 6


def window_hashes(texts: Texts, width: int):
    """Words, first word of every window, and the two hashes of every window."""
    words = texts.words()
    h = words.hashes()
    n = max(0, len(h) - width + 1)
    inside = np.flatnonzero(words.doc[:n] == words.doc[width - 1 :][:n]) if n else np.zeros(0, np.int64)
    long_hash = mixed(rolling(h, width, 0x9E3779B97F4A7C15))[inside] if n else np.zeros(0, np.uint64)
    check = (mixed(rolling(mixed(h), width, 0xC2B2AE3D27D4EB4F))[inside] >> np.uint64(48)).astype(np.uint16) if n else np.zeros(0, np.uint16)
    return words, inside, long_hash, check


def distinct(long_hash: np.ndarray, check: np.ndarray):
    """Sorted distinct entries, whether each occurs more than once, and the entry of every window."""
    order = np.lexsort((check, long_hash))
    a, b = long_hash[order], check[order]
    fresh = np.ones(len(a), bool)
    fresh[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
    entry = np.empty(len(a), np.int64)
    entry[order] = np.cumsum(fresh) - 1
    counts = np.diff(np.append(np.flatnonzero(fresh), len(a)))
    return a[fresh], b[fresh], counts > 1, entry


def _parts(table: pa.Table, name: str) -> Iterator[Texts]:
    """The rows of a table in slices of a few megabytes of text."""
    for batch in table.select([name]).to_batches():
        for _, texts in chunks(batch, name):
            yield texts


def _hashes(table: pa.Table, width: int) -> tuple[np.ndarray, np.ndarray]:
    """The two hashes of every window of a group, in order."""
    made = [window_hashes(texts, width)[2:] for texts in _parts(table, "text")]
    return tuple(np.concatenate([m[k] for m in made] or [np.zeros(0, kind)]) for k, kind in enumerate((np.uint64, np.uint16)))


def layout(text_bytes_: int, message_windows: int) -> tuple[int, int]:
    """Numbers of groups and of buckets for an input of so many bytes of text."""
    group_bytes = max(1, int((message_windows * WORD_BYTES * text_bytes_) ** 0.5))
    groups = max(1, -(-text_bytes_ // group_bytes))
    return groups, groups


def messages(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 35, message_windows: int = 256) -> tuple[DataFrame, DataFrame]:
    """The rows by group, and what groups send: bucket, grp, and the packed entries."""
    require_columns(docs, id_col, text_col)
    total = docs.agg(F.coalesce(F.sum(text_bytes(text_col)), F.lit(0))).first()[0]
    groups, buckets = layout(total, message_windows)
    rows = docs.select(
        F.pmod(F.xxhash64(id_col, text_col), F.lit(groups)).alias("grp"), F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text")
    )

    def send(table: pa.Table) -> pa.Table:
        long_hash, check, twice, _ = distinct(*_hashes(table, width))
        grp = table.column("grp")[0].as_py()
        bucket = ((long_hash >> np.uint64(32)) * np.uint64(buckets)) >> np.uint64(32)
        cut = np.searchsorted(bucket, np.arange(buckets + 1, dtype=np.uint64))
        held = np.flatnonzero(np.diff(cut))
        parts = [(cut[k], cut[k + 1]) for k in held]
        return pa.table(
            {
                "bucket": pa.array(held.astype(np.int64)),
                "grp": pa.array(np.full(len(held), grp, np.int64)),
                "long": pa.array([long_hash[i:j].tobytes() for i, j in parts], pa.binary()),
                "check": pa.array([check[i:j].tobytes() for i, j in parts], pa.binary()),
                "twice": pa.array([np.packbits(twice[i:j]).tobytes() for i, j in parts], pa.binary()),
            }
        )

    return rows, rows.groupBy("grp").applyInArrow(send, "bucket long, grp long, long binary, check binary, twice binary")


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 35, message_windows: int = 256) -> DataFrame:
    """Per document: doc_id, n_words, n_removed, kept_text and kept_sha256."""
    rows, entries = messages(docs, id_col, text_col, width, message_windows)
    kind = dict(rows.dtypes)["doc_id"]

    def answer(table: pa.Table) -> pa.Table:
        longs = [np.frombuffer(x, np.uint64) for x in table.column("long").to_pylist()]
        checks = [np.frombuffer(x, np.uint16) for x in table.column("check").to_pylist()]
        sizes = [len(x) for x in longs]
        local = [np.unpackbits(np.frombuffer(x, np.uint8), count=n).astype(bool) for x, n in zip(table.column("twice").to_pylist(), sizes, strict=True)]
        _, _, met, entry = distinct(np.concatenate(longs), np.concatenate(checks))
        repeated = met[entry] | np.concatenate(local)
        cut = np.cumsum([0, *sizes])
        return pa.table(
            {
                "grp": table.column("grp"),
                "bucket": table.column("bucket"),
                "bits": pa.array([np.packbits(repeated[i:j]).tobytes() for i, j in zip(cut[:-1], cut[1:], strict=True)], pa.binary()),
                "n": pa.array(np.array(sizes, np.int64)),
            }
        )

    def cut_out(table: pa.Table, answers: pa.Table) -> pa.Table:
        _, _, _, entry = distinct(*_hashes(table, width))
        said = sorted(zip(*(answers.column(c).to_pylist() for c in ("bucket", "bits", "n")), strict=True))
        bits = [np.unpackbits(np.frombuffer(b, np.uint8), count=n) for _, b, n in said]
        told = np.concatenate(bits).astype(bool)[entry] if len(entry) else np.zeros(0, bool)
        out = {"n_words": [], "n_removed": [], "kept_text": [], "kept_sha256": []}
        done = 0
        for texts in _parts(table, "text"):
            words, begin, _, _ = window_hashes(texts, width)
            repeated = told[done : done + len(begin)]
            done += len(begin)
            edge = np.zeros(len(words.start) + width + 1, np.int64)
            np.add.at(edge, begin[repeated], 1)
            np.add.at(edge, begin[repeated] + width, -1)
            gone = np.cumsum(edge)[: len(words.start)] > 0
            removed = np.bincount(words.doc[gone], minlength=texts.n)
            for k in range(texts.n):
                found = texts.one(k).split()
                if removed[k]:
                    mask = gone[words.first[k] : words.first[k + 1]]
                    found = [w for w, g in zip(found, mask.tolist(), strict=True) if not g]
                kept = b" ".join(found)
                out["kept_text"].append(kept)
                out["kept_sha256"].append(hashlib.sha256(kept).hexdigest())
            out["n_words"].append(words.count)
            out["n_removed"].append(removed)
        return pa.table(
            {
                "doc_id": table.column("doc_id"),
                "n_words": pa.array(np.concatenate(out["n_words"])),
                "n_removed": pa.array(np.concatenate(out["n_removed"])),
                "kept_text": pa.array(out["kept_text"], pa.binary()).cast(pa.string()),
                "kept_sha256": pa.array(out["kept_sha256"]),
            }
        )

    answers = entries.groupBy("bucket").applyInArrow(answer, "grp long, bucket long, bits binary, n long")
    return (
        rows.groupBy("grp")
        .cogroup(answers.groupBy("grp"))
        .applyInArrow(cut_out, f"doc_id {kind}, n_words long, n_removed long, kept_text string, kept_sha256 string")
    )


def op10_substring_dedup(spark, sf_dir: str) -> DataFrame:
    return remove_repeats(load(spark, sf_dir, "documents")).drop("kept_text")


ORACLE = r"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(COALESCE(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
win AS (SELECT r, i, array_to_string(w[i:i + 34], ' ') AS g FROM (SELECT r, w, unnest(range(1, len(w) - 33)) AS i FROM d WHERE len(w) >= 35)),
rep AS (SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY g) AS k FROM win) WHERE k > 1),
gone AS (SELECT DISTINCT r, unnest(range(i, i + 35)) AS j FROM rep),
kept AS (
  SELECT x.r, string_agg(x.word, ' ' ORDER BY x.j) AS t FROM (SELECT r, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS j FROM d) x
  LEFT JOIN gone ON gone.r = x.r AND gone.j = x.j WHERE gone.j IS NULL GROUP BY x.r),
c AS (SELECT r, count(*) AS n FROM gone GROUP BY r)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(COALESCE(c.n, 0) AS BIGINT) AS n_removed, sha256(COALESCE(kept.t, '')) AS kept_sha256
FROM d LEFT JOIN c ON c.r = d.r LEFT JOIN kept ON kept.r = d.r
"""
