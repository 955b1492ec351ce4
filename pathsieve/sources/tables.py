"""Reading and writing tables: given tables, logs with bad records, partitioned stores."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: What each table that the library reads must have.
REQUIRED = {
    "events": "event_id ts user_id event_type value props", "orders": "o_orderkey o_custkey o_totalprice o_orderdate o_orderpriority",
    "lineitem": "l_suppkey l_shipdate l_extendedprice l_quantity", "customer": "c_custkey c_name c_nationkey c_mktsegment",
    "nation": "n_nationkey n_name n_regionkey", "region": "r_regionkey r_name", "supplier": "s_suppkey s_name s_nationkey",
    "documents": "doc_id text lang", "conversations": "conv_id turn role text", "embeddings": "vec_id embedding label", "labels": "doc_id quality toxic",
}


def require_columns(df: DataFrame, names: str, what: str) -> DataFrame:
    if missing := set(names.split()) - set(df.columns):
        raise ValueError(f"{what} lacks {sorted(missing)}")
    return df


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; columns that a query does not use are pruned from the scan."""
    return require_columns(spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet"), REQUIRED.get(name, ""), name)


def micros(ts) -> "F.Column":
    """Microseconds since 1970 of a zone-less or zoned timestamp column read as UTC."""
    return F.unix_micros(F.from_utc_timestamp(ts.cast("timestamp"), F.current_timezone()))


LOG_SCHEMA = "oid bigint, ts timestamp, x bigint, y bigint, _bad string"


def read_logs(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    """Location logs as CSV or JSON lines; records that do not parse keep their text in _bad."""
    return spark.read.schema(LOG_SCHEMA).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_bad").option("header", "true").format(kind).load(path)


def write_store(df: DataFrame, path: str, by: str = "phase", within: str = "cell") -> None:
    """A folder for each phase, sorted by cell inside files, so a lookup prunes folders and row groups; writing a phase
    again replaces that phase only."""
    df.repartition(by).sortWithinPartitions(within).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(by).parquet(path)
