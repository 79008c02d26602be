"""The planted-role workload: order lines as argument instances with a known role.

An order is a frame, a customer bucket the verb, the line's slot its role; voice and a second
alternation move roles to other positions, and noise breaks the link between the two.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from rolegraph.io.sources import load_table

#: Relation and preposition of each place.
RELATIONS = ("SBJ", "OBJ", "ADV", "TMP", "LOC", "DIR", "ADV", "OBJ", "TMP", "LGS")
PREPOSITIONS = ("", "", "with", "", "in", "to", "", "", "", "by")
N_VERBS, N_ROLES, N_HEADS = 50, 6, 36


def _pick(values: tuple[str, ...], at: Column) -> Column:
    return F.element_at(F.array(*[F.lit(v) for v in values]), (at + 1).cast("int"))


def order_roles(spark: SparkSession, sf_dir: str, parse_kind: str = "gold", arg_kind: str = "gold") -> DataFrame:
    """Instances of the planted workload. One shuffle by order; the dimension tables are joined by Catalyst's choice."""
    lines = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_extendedprice", "l_quantity", "l_shipdate")
    orders = load_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority")
    part = load_table(spark, sf_dir, "part").select("p_partkey", "p_size")
    in_order = W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_quantity", "l_shipdate")
    slotted = lines.withColumn("slot", F.row_number().over(in_order))
    slot = F.col("slot")
    if arg_kind == "gold":
        slotted = slotted.where(slot <= N_ROLES)
    else:
        slotted = slotted.where((slot > N_ROLES) | ((F.col("l_partkey") + 13 * F.col("l_suppkey")) % 12 != 0))
    joined = slotted.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(part, F.col("l_partkey") == F.col("p_partkey"))
    verb = F.col("o_custkey") % N_VERBS
    passive = F.col("o_orderstatus") == "P"
    role = F.when(slot <= N_ROLES, slot - 1).otherwise(0)
    swapped = ~passive & (verb % 3 == 0) & (F.col("o_orderpriority") == "5-LOW")
    place = (
        F.when((7 * F.col("l_partkey") + F.col("l_suppkey")) % 10 == 0, 6 + F.col("l_suppkey") % 3)
        .when(swapped, F.when(role == 0, 2).when(role == 1, 0).otherwise(role))
        .when(passive, F.when(role == 0, 9).when(role == 1, 0).otherwise(role))
        .otherwise(role)
    )
    if parse_kind == "auto":
        place = F.when((3 * F.col("l_partkey") + 11 * F.col("l_suppkey")) % 20 < 3, 6 + F.col("l_partkey") % 3).otherwise(place)
    return (
        joined.withColumns({"__place": place.cast("int"), "__role": role})
        .select(
            F.concat_ws("-", F.col("l_orderkey").cast("string"), slot.cast("string")).alias("instance_id"),
            verb.cast("string").alias("verb"),
            F.col("l_orderkey").alias("frame_id"),
            F.concat(F.lit("h"), ((6 * F.col("__role") + (F.col("p_size") * F.col("p_size")) % 13) % N_HEADS).cast("string")).alias("head"),
            F.when(F.col("l_quantity").cast("int") % 20 == 0, "CD").when(F.col("__role").isin(3, 4), "NNP").otherwise("NN").alias("pos"),
            F.when(passive, "passive").otherwise("active").alias("voice"),
            F.when(F.col("__place") == 0, "left").otherwise("right").alias("side"),
            _pick(RELATIONS, F.col("__place")).alias("rel"),
            _pick(PREPOSITIONS, F.col("__place")).alias("prep"),
            F.when(slot <= N_ROLES, F.concat(F.lit("A"), (slot - 1).cast("string"))).otherwise("NONE").alias("gold"),
        )
    )


def verb_lexicon(spark: SparkSession) -> DataFrame:
    """Planted numbers of alternations and of semantic classes of each verb; fixed size."""
    v = F.col("id")
    return spark.range(N_VERBS).select(
        v.cast("string").alias("verb"),
        (1 + v % 7).cast("int").alias("n_classes"),
        (2 + (v % 3 == 0).cast("int")).cast("int").alias("n_alternations"),
    )


def observed_lexicon(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The lexicon of the verbs that the orders hold, with each verb's frames and the ways of placing roles seen in them: as planted, passive, swapped."""
    orders = load_table(spark, sf_dir, "orders").select((F.col("o_custkey") % N_VERBS).alias("v"), "o_orderstatus", "o_orderpriority").where("v IS NOT NULL")
    v = F.col("v")
    way = F.when(F.col("o_orderstatus") == "P", "passive").when((v % 3 == 0) & (F.col("o_orderpriority") == "5-LOW"), "swapped").otherwise("planted")
    counted = orders.groupBy("v", way.alias("way")).agg(F.count("*").alias("n")).groupBy("v").agg(F.count("*").cast("int").alias("n_alternations"), F.sum("n").alias("frames"))
    return counted.select(v.cast("string").alias("verb"), (1 + v % 7).cast("int").alias("n_classes"), "n_alternations", "frames")
