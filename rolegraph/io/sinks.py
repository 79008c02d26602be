"""Writers for assignments, edges and reports."""

from __future__ import annotations

from pyspark.sql import DataFrame


def write_edges(edges: DataFrame, path: str) -> None:
    """One folder a layer, so reading a layer prunes the others."""
    edges.write.mode("overwrite").partitionBy("layer").parquet(path)


def write_assignment(assignment: DataFrame, table: str, buckets: int = 64) -> None:
    """A table bucketed by verb: joins and re-clustering by verb need no shuffle."""
    assignment.write.mode("overwrite").bucketBy(buckets, "verb").sortBy("verb").saveAsTable(table)


def write_report(report: DataFrame, path: str, form: str = "json") -> None:
    writer = report.write.mode("overwrite")
    writer.option("header", True).csv(path) if form == "csv" else writer.format(form).save(path)
