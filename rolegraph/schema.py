"""Explicit schemas and small helpers that every stage shares."""

from __future__ import annotations

from pyspark.sql import DataFrame

INSTANCES = (
    "instance_id string, verb string, frame_id long, head string, pos string, voice string, side string, "
    "rel string, prep string, gold string"
)
SENTENCES = "sent_id long, lang string, tokens array<struct<idx:int,form:string,lemma:string,pos:string,head:int,rel:string>>"
CONSTITUENTS = "sent_id long, nodes array<struct<node:int,parent:int,cat:string,fn:string,token:int>>"
TABLES = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey long, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "embeddings": "vec_id long, embedding array<float>, label int",
    "pages": "page_id long, url string, html string",
    "benchmark": "item_id long, text string",
    "labels": "doc_id long, quality int, toxic int",
    "conversations": "conv_id long, turn long, role string, text string",
}


def require_columns(df: DataFrame, *names: str) -> DataFrame:
    missing = [n for n in names if n not in df.columns]
    if missing:
        raise ValueError(f"missing columns: {', '.join(missing)}")
    return df
