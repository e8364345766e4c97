"""Access to the tables, with declared schemas, and durable intermediate results."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import types as T

_KINDS = {
    "int": T.IntegerType(), "long": T.LongType(), "double": T.DoubleType(), "string": T.StringType(), "boolean": T.BooleanType(),
    "timestamp_ntz": T.TimestampNTZType(), "array<int>": T.ArrayType(T.IntegerType()), "array<string>": T.ArrayType(T.StringType()),
}


def schema(text: str) -> T.StructType:
    """Of "name kind, name kind, ..."; needs no session, other than a DDL string."""
    return T.StructType([T.StructField(n, _KINDS[k]) for n, k in (x.split() for x in text.split(", "))])


_DDL = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey long, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string",
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
}
SCHEMAS = {k: schema(v) for k, v in _DDL.items()}

#: Tables of the engine's own.
BASKETS = schema("tid long, items array<int>")
ITEMSETS = schema("k int, items array<int>, sup long")
LEDGER = schema("method string, k int, part string, n_cands long, scanned boolean, rows_scanned long, seconds double")
PRUNED = schema("method string, k int, step string, n_gone long")
CHANGES = schema("tid long, op string, items array<string>, seq long")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.schema(SCHEMAS[name]).parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir; in local runs without one, a new folder."""
    found = spark.sparkContext.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = tempfile.mkdtemp(prefix="upkeep-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def keep(df: DataFrame) -> DataFrame:
    """df written to the shared folder and read back: worked out once, with its lineage cut."""
    path = f"{shared_dir(df.sparkSession)}/keep-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def keep_counted(df: DataFrame, **counts: Column) -> tuple[DataFrame, dict[str, int]]:
    """keep(df) and aggregates over its rows, observed while it is written: one job for both."""
    seen = Observation()
    kept = keep(df.observe(seen, *(c.alias(n) for n, c in counts.items())))
    return kept, {k: int(v or 0) for k, v in seen.get.items()}
