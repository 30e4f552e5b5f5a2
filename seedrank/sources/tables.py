"""Tables with explicit schemas, edge lists in common formats, and the graph store."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: The tables' physical schemas.
SCHEMAS = {
    "events": "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "customer": "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey long, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "region": "r_regionkey int, r_name string",
    "pages": "page_id long, url string, html string",
}


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One table, without a job to infer its schema."""
    reader = spark.read.schema(SCHEMAS[name]) if name in SCHEMAS else spark.read
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, fmt: str = "csv", sep: str = "\t", comment: str = "#") -> DataFrame:
    """src, dst of an edge list: csv (with comment lines), json, orc or parquet."""
    if fmt == "csv":
        return spark.read.schema("src long, dst long").csv(path, sep=sep, comment=comment, mode="FAILFAST")
    if fmt == "json":
        return spark.read.schema("src long, dst long").json(path)
    return spark.read.format(fmt).load(path).select(F.col("src").cast("long"), F.col("dst").cast("long"))


def write_edges(edges: DataFrame, path: str, fmt: str = "csv", sep: str = "\t") -> str:
    writer = edges.select("src", "dst").write.mode("overwrite")
    writer.csv(path, sep=sep) if fmt == "csv" else writer.format(fmt).save(path)
    return path


def write_graph(vertices: DataFrame, edges: DataFrame, path: str) -> str:
    """Write once, read many: both tables as Parquet, laid out by partition id."""
    vertices.repartition("pid").write.mode("overwrite").partitionBy("pid").parquet(f"{path}/vertices")
    edges.repartition("src_pid").write.mode("overwrite").partitionBy("src_pid").parquet(f"{path}/edges")
    return path


def open_graph(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    return spark.read.parquet(f"{path}/vertices"), spark.read.parquet(f"{path}/edges")


def write_bucketed(edges: DataFrame, name: str, buckets: int) -> str:
    """Edges bucketed and sorted by src, so that every superstep's join reads them in place."""
    edges.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src").saveAsTable(name)
    return name


def write_ranks(ranks: DataFrame, path: str, top: int | None = None) -> str:
    """Ranks as Parquet; or the `top` best as one CSV."""
    if top is None:
        ranks.write.mode("overwrite").parquet(path)
    else:
        ranks.orderBy(F.col("pr").desc(), "id").limit(top).write.mode("overwrite").csv(path, header=True)
    return path
