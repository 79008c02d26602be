"""Readers: the given tables, column-format dependency files and indented constituent files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from rolegraph.schema import INSTANCES, SENTENCES, TABLES


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; the schema is explicit where it has no timestamps, so no footer is read to infer it."""
    reader = spark.read.schema(TABLES[name]) if name in TABLES else spark.read
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def read_instances(spark: SparkSession, path: str, form: str = "parquet") -> DataFrame:
    """Argument instances from parquet, json or csv (with a header) files.

    The schema is explicit, so nothing is read to infer it; absent columns are null, further ones are not read. Rows
    that do not fit the schema fail the read instead of becoming nulls. In csv an empty field is null and "" is empty.
    """
    reader = spark.read.schema(INSTANCES)
    if form == "csv":  # the null mark must differ from the empty string, or Spark reads both as null
        return reader.option("header", True).option("enforceSchema", False).option("mode", "FAILFAST").option("nullValue", "\0").option("emptyValue", "").csv(path)
    return reader.option("mode", "FAILFAST").format(form).load(path)


def read_dependency(spark: SparkSession, path: str) -> DataFrame:
    """Sentences from text files with one token a line (idx, form, lemma, pos, head, rel by tabs) and blank lines between.

    Spark's text source with a blank line as separator makes a sentence one row, so files split freely;
    the rest is JVM expressions.
    """
    blocks = spark.read.option("lineSep", "\n\n").text(path).where(F.trim("value") != "")
    cells = F.transform(F.filter(F.split("value", "\n"), lambda x: F.length(F.trim(x)) > 0), lambda x: F.split(x, "\t"))
    token = lambda c: F.struct(
        c[0].cast("int").alias("idx"), c[1].alias("form"), c[2].alias("lemma"), c[3].alias("pos"), c[4].cast("int").alias("head"), c[5].alias("rel")
    )
    return blocks.select(F.xxhash64("value").alias("sent_id"), F.lit(None).cast("string").alias("lang"), F.transform(cells, token).alias("tokens"))


def read_constituents(spark: SparkSession, path: str) -> DataFrame:
    """Constituent trees: one node a line (node, parent, cat, fn, token by tabs; empty token for inner nodes)."""
    blocks = spark.read.option("lineSep", "\n\n").text(path).where(F.trim("value") != "")
    cells = F.transform(F.filter(F.split("value", "\n"), lambda x: F.length(F.trim(x)) > 0), lambda x: F.split(x, "\t", -1))
    node = lambda c: F.struct(
        c[0].cast("int").alias("node"), c[1].try_cast("int").alias("parent"), c[2].alias("cat"), c[3].alias("fn"), F.try_element_at(c, F.lit(5)).try_cast("int").alias("token")
    )
    return blocks.select(F.xxhash64("value").alias("sent_id"), F.transform(cells, node).alias("nodes"))


class _Block(InputPartition):
    def __init__(self, lines: list[str]):
        self.lines = lines


class DependencySource(DataSource):
    """`spark.read.format("rolegraph-dependency").option("text", ...)`: parses given as a string, for SQL users and tests."""

    @classmethod
    def name(cls) -> str:
        return "rolegraph-dependency"

    def schema(self) -> str:
        return SENTENCES

    def reader(self, schema):
        return _DependencyReader(self.options.get("text", ""))


class _DependencyReader(DataSourceReader):
    def __init__(self, text: str):
        self.blocks = [b for b in text.split("\n\n") if b.strip()]

    def partitions(self):
        step = 256
        return [_Block(self.blocks[k : k + step]) for k in range(0, len(self.blocks), step)] or [_Block([])]

    def read(self, partition):
        for n, block in enumerate(partition.lines):
            rows = [x.split("\t") for x in block.splitlines() if x.strip()]
            yield n, None, [(int(c[0]), c[1], c[2], c[3], int(c[4]), c[5]) for c in rows]

