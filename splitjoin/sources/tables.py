"""The given tables with declared schemas; a file that lacks a column or has it in another kind of type is refused."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import ArrayType, FractionalType, IntegralType, StructType

from ..functions.ship import ship_code

SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey long, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string",
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp",
    "events": "event_id long, ts timestamp, user_id long, event_type string, value double, props string",
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "labels": "doc_id long, quality int, toxic int",
    "pages": "page_id long, url string, html string",
    "benchmark": "item_id long, text string",
    "embeddings": "vec_id long, embedding array<float>, label int",
    "conversations": "conv_id long, turn long, role string, text string",
}


def scan(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table as its file has it; columns beyond the declared ones stay. Whole numbers, fractions and timestamps may differ in width."""
    ship_code(spark)
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    want = StructType.fromDDL(SCHEMAS[name])
    missing = [f.name for f in want if f.name not in df.columns]
    if missing:
        raise ValueError(f"{name} lacks {', '.join(missing)}")
    other = [f.name for f in want if _kind(f.dataType) != _kind(df.schema[f.name].dataType)]
    if other:
        raise ValueError(f"{name} has {', '.join(other)} in another type than {SCHEMAS[name]}")
    return df


def _kind(kind) -> str:
    if isinstance(kind, ArrayType):
        return f"array of {_kind(kind.elementType)}"
    if isinstance(kind, IntegralType):
        return "whole number"
    return "fraction" if isinstance(kind, FractionalType) else kind.typeName().removesuffix("_ntz")
