"""Shared helpers: the shared folder, staged tables, and vectorised word and hash kernels.

The kernels work on whole Arrow batches: one byte buffer holds many texts, words are cut with a
lookup table, and hashes are built column by column, so no Python loop runs over words.
"""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words everywhere in this subpackage: runs of anything but ASCII white space.
WORD_PATTERN = r"[^\x20\x09-\x0D]+"
#: Text bytes handled at once by a kernel; a longer single text is handled alone.
CHUNK_BYTES = 4 << 20

_SPACE = np.zeros(256, bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def require_columns(df: DataFrame, *names: str) -> None:
    """Raises ValueError when df lacks one of the named columns."""
    missing = [n for n in names if n not in df.columns]
    if missing:
        raise ValueError(f"missing columns: {', '.join(missing)}")


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


_local: list[str] = []
_made: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """A new folder below spark.checkpoint.dir. Where that is unset, a local one serves a local master; elsewhere it is an error."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        master = spark.sparkContext.master
        if master != "local" and not master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        if not _local:
            _local.append("file://" + tempfile.mkdtemp(prefix="llm-"))
        base = _local[0]
    _made.append(f"{base.rstrip('/')}/llm-{uuid.uuid4().hex}")
    return _made[-1]


def staged(df: DataFrame, partitions: int | None = None) -> DataFrame:
    """Writes df to the shared folder and reads it back: lineage ends there and survives lost executors."""
    spark = df.sparkSession
    path = shared_dir(spark)
    (df if partitions is None else df.coalesce(partitions)).write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


class Scratch:
    """Staged tables made inside a `with` block. keep() stages its argument and removes all others of the block."""

    def __init__(self, spark: SparkSession):
        self.spark, self.begin = spark, len(_made)

    def __enter__(self) -> Scratch:
        return self

    def __exit__(self, kind, value, trace) -> None:
        if kind is not None:
            release(self.spark, self.begin)

    def keep(self, df: DataFrame) -> DataFrame:
        out = staged(df)
        last = _made.pop()
        release(self.spark, self.begin)
        _made.append(last)
        return out


def release(spark: SparkSession, begin: int = 0) -> None:
    """Removes the staged tables of this process, from the begin-th on; DataFrames that still read them become void."""
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    for path in _made[begin:]:
        at = jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(conf).delete(at, True)
    del _made[begin:]


def text_bytes(text: str | Column = "text") -> Column:
    return F.coalesce(F.octet_length(F.col(text) if isinstance(text, str) else text), F.lit(0)).cast("long")


def word_count(text: str = "text") -> Column:
    """Words of a text as a JVM expression; null has none."""
    return F.coalesce(F.regexp_count(F.col(text), F.lit(WORD_PATTERN)), F.lit(0)).cast("long")


def as_text(col: str = "doc_id") -> Column:
    return F.coalesce(F.col(col).cast("string"), F.lit(""))


def map_texts(
    df: DataFrame,
    kernel: Callable[[], Callable[[Texts], dict]],
    schema: str,
    carry: list[Column],
    text: str = "text",
) -> DataFrame:
    """Runs a batch kernel over the texts of df and puts its columns beside the carried ones.

    kernel() is called once in each task, so tables are built there once. Carried columns pass
    through Arrow untouched and may be structs, which keeps clashing names apart.
    """
    picked = df.select(*carry, F.col(text).cast("string").alias("__text"))
    names = picked.columns[:-1]
    out = picked.limit(0).drop("__text").schema
    for field in _parse(schema):
        out.add(field)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = kernel()
        for batch in batches:
            for part, texts in chunks(batch, "__text"):
                made = f(texts)
                yield pa.RecordBatch.from_arrays(
                    [part.column(part.schema.get_field_index(n)) for n in names] + [pa.array(v) if not isinstance(v, pa.Array) else v for v in made.values()],
                    names=[*names, *made],
                )

    return picked.mapInArrow(run, out)


def _parse(schema: str):
    from pyspark.sql.types import StructType

    return StructType.fromDDL(schema).fields


class Texts:
    """Texts of one chunk: their bytes in one buffer, and where each begins."""

    def __init__(self, column: pa.Array):
        column = column.fill_null("") if column.null_count else column
        if not pa.types.is_large_string(column.type):
            column = column.cast(pa.large_string())
        offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
        data = column.buffers()[2]
        whole = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
        self.n = len(column)
        self.buf = whole[offsets[0] : offsets[-1]] if len(offsets) else whole[:0]
        self.at = (offsets - offsets[0]) if len(offsets) else np.zeros(1, np.int64)

    def one(self, k: int) -> bytes:
        return self.buf[self.at[k] : self.at[k + 1]].tobytes()

    def words(self, lower: bool = False) -> Words:
        return Words(self, lower)


class Words:
    """Word boundaries of a chunk: start, end (bytes), document of each word, and first word of each document."""

    def __init__(self, texts: Texts, lower: bool = False):
        self.buf = _LOWER[texts.buf] if lower else texts.buf
        solid = ~_SPACE[texts.buf]
        edge = np.zeros(len(solid) + 1, bool)
        edge[texts.at] = True
        before = np.empty_like(solid)
        before[:1], before[1:] = False, solid[:-1]
        self.start = np.flatnonzero(solid & (~before | edge[:-1]))
        after = np.empty_like(solid)
        after[-1:], after[:-1] = False, solid[1:]
        self.end = np.flatnonzero(solid & (~after | edge[1:])) + 1
        self.first = np.searchsorted(self.start, texts.at).astype(np.int64)
        self.count = np.diff(self.first)
        self.doc = np.repeat(np.arange(texts.n), self.count)

    def hashes(self, seed: int = 1) -> np.ndarray:
        """A 64-bit hash of each word, built one byte position at a time over all words that long."""
        table = byte_table(seed)
        size = self.end - self.start
        order = np.argsort(-size, kind="stable")
        start, longest_first = self.start[order], -size[order]
        h = np.full(len(order), seed, np.uint64)
        mult = np.uint64(0x9E3779B97F4A7C15 | 1)
        live, j = len(order), 0
        while live:
            live = int(np.searchsorted(longest_first, -j, "left"))
            if not live:
                break
            h[:live] = h[:live] * mult + table[self.buf[start[:live] + j]]
            j += 1
        out = np.empty_like(h)
        out[order] = mixed(h ^ size[order].astype(np.uint64))
        return out


def byte_table(seed: int) -> np.ndarray:
    return mixed(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD1B54A32D192ED03) + np.uint64(seed * 0x632BE59B))


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


def rolling(h: np.ndarray, width: int, base: int) -> np.ndarray:
    """Polynomial hash of every run of `width` values, in log(width) vector steps; entry i is of h[i:i+width]."""
    n = len(h) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    power, span, block = np.uint64(base | 1), 1, h
    done, out = 0, np.zeros(n, np.uint64)
    left = width
    with np.errstate(over="ignore"):
        while left:
            if left & 1:
                out = out * power + block[done : done + n]
                done += span
            left >>= 1
            if left:
                block = block[: len(block) - span] * power + block[span:]
                power, span = power * power, span * 2
    return out


def chunks(batch: pa.RecordBatch, text: str, limit: int = CHUNK_BYTES) -> Iterator[tuple[pa.RecordBatch, Texts]]:
    """Slices of a batch with at most `limit` bytes of text each, or one row."""
    k = batch.schema.get_field_index(text)
    texts = Texts(batch.column(k))
    begin = 0
    while begin < texts.n:
        end = max(begin + 1, int(np.searchsorted(texts.at, texts.at[begin] + limit, "right")) - 1)
        part = batch.slice(begin, end - begin)
        yield part, Texts(part.column(k))
        begin = end
