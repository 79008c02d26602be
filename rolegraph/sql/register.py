"""SQL surface: views over the given tables and instances, functions, and table functions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType

from rolegraph.io.sources import DependencySource, load_table
from rolegraph.partition.thresholds import ThresholdSchedule
from rolegraph.prep.planted import order_roles, verb_lexicon

VIEWS = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "labels")


@udtf(returnType="step int, gamma_level int, beta_steps int, beta double, gamma double")
class ThresholdSteps:
    """threshold_steps(): the schedule as a table."""

    def eval(self):
        for n, level, b, beta, gamma in ThresholdSchedule().steps():
            yield n, level, b, beta, gamma


@pandas_udf(DoubleType())
def abs_max(values: pd.Series) -> float:
    """The value of largest magnitude, with its sign: best alignment of mixed similarities."""
    values = values.dropna()
    return float(values.iloc[values.abs().to_numpy().argmax()]) if len(values) else float("nan")


def induce_roles(spark: SparkSession, table: str, method: str = "agglomerative"):
    """Roles for a registered table of instances; the result is also the view <table>_roles."""
    from rolegraph.api import RoleInducer
    from rolegraph.partition.labels import label_instances

    out = label_instances(RoleInducer(method).assign(spark.table(table)))
    out.createOrReplaceTempView(f"{table}_roles")
    return out


def register(spark: SparkSession, sf_dir: str | None = None) -> None:
    spark.udtf.register("threshold_steps", ThresholdSteps)
    spark.udf.register("abs_max", abs_max)
    spark.dataSource.register(DependencySource)
    verb_lexicon(spark).createOrReplaceTempView("verb_lexicon")
    if sf_dir:
        for name in VIEWS:
            load_table(spark, sf_dir, name).createOrReplaceTempView(name)
        order_roles(spark, sf_dir).createOrReplaceTempView("order_roles")


def view_names(spark: SparkSession) -> list[str]:
    return [r["viewName"] for r in spark.sql("SHOW VIEWS").select(F.col("viewName")).collect()]
