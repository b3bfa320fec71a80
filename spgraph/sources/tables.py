"""Reading and writing: the given tables with explicit schemas, delimited and JSON text, tuples, and clustered tables."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from spgraph.storage import new_path

_SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "pages": "page_id bigint, url string, html string",
    "benchmark": "item_id bigint, text string",
    "labels": "doc_id bigint, quality int, toxic int",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}
TABLES = tuple(_SCHEMAS)


def schema(name: str) -> T.StructType:
    return T.StructType.fromDDL(_SCHEMAS[name])


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; column names and types are checked against the declared schema, not inferred from data."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    want = {f.name: f.dataType for f in schema(name)}
    have = {f.name: f.dataType for f in df.schema}
    wrong = [c for c in want if have.get(c) != want[c]]
    if wrong:
        raise TypeError(f"table {name}: columns {wrong} are missing or have another type")
    return df.select(*want)


def read_delimited(spark: SparkSession, path: str, ddl: str, sep: str = "|", header: bool = True, mode: str = "FAILFAST") -> DataFrame:
    """Delimited text with a declared schema; ``mode`` says what happens to malformed rows."""
    return spark.read.schema(ddl).option("sep", sep).option("header", header).option("mode", mode).csv(path)


def read_json(spark: SparkSession, path: str, ddl: str, mode: str = "FAILFAST") -> DataFrame:
    return spark.read.schema(ddl).option("mode", mode).json(path)


def from_tuples(spark: SparkSession, rows: Iterable[tuple], ddl: str) -> DataFrame:
    """A small in-memory relation, for parameters and hand-made graphs."""
    return spark.createDataFrame(list(rows), ddl)


def write_clustered(edges: DataFrame, table: str, buckets: int, by: str = "i", order: str = "j") -> DataFrame:
    """Store edges bucketed and sorted by one end, so that joins on it need no exchange of the edges.

    Buckets hold many tasks' rows unless they are dealt out first; the exchange here is paid once a load.
    """
    path = new_path(edges.sparkSession, table)
    edges.repartition(buckets, by).write.mode("overwrite").option("path", path).bucketBy(buckets, by).sortBy(by, order).format("parquet").saveAsTable(table)
    return edges.sparkSession.table(table)


def write_partitioned(edges: DataFrame, path: str, by: str) -> DataFrame:
    """Store edges in a folder for each value of ``by`` (an edge type: few values), so that reads prune."""
    edges.repartition(by).write.mode("overwrite").partitionBy(by).parquet(path)
    return edges.sparkSession.read.parquet(path)


def counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(table, rows)`` of all given tables."""
    parts = [read(spark, sf_dir, t).agg(F.count("*").alias("n_rows")).select(F.lit(t).alias("table_name"), "n_rows") for t in sorted(TABLES)]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out
