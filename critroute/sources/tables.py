"""The given tables, arc lists in several formats, and the stored index."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Columns that the route engine reads; scans never ask for others.
SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp",
}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; the schema is stated where it is fixed, read from the file elsewhere."""
    reader = spark.read
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def check_schema(df: DataFrame, name: str) -> DataFrame:
    """Fails early if a column of ``SCHEMAS`` is missing."""
    wanted = [part.strip().split(" ")[0] for part in SCHEMAS[name].split(",")]
    missing = set(wanted) - set(df.columns)
    if missing:
        raise ValueError(f"{name} lacks {sorted(missing)}")
    return df


def write_arcs(edges: DataFrame, path: str, fmt: str) -> None:
    """Arcs as parquet, orc, json, csv, or text lines ``a u v w c1 ...``."""
    if fmt == "text":
        edges.select(F.concat_ws(" ", F.lit("a"), *edges.columns).alias("value")).write.text(path)
    else:
        writer = edges.write.option("header", True) if fmt == "csv" else edges.write
        writer.format(fmt).save(path)


def read_arcs(spark: SparkSession, path: str, fmt: str, names: list[str]) -> DataFrame:
    """Arcs of any of these formats, all columns 64-bit integers."""
    if fmt == "text":
        parts = F.split("value", " ")
        return spark.read.text(path).where(F.col("value").startswith("a ")).select(*[parts[i + 1].cast("long").alias(c) for i, c in enumerate(names)])
    reader = spark.read.schema(", ".join(f"{c} long" for c in names))
    return (reader.option("header", True) if fmt == "csv" else reader).format(fmt).load(path).select(*names)


def save_index(labels: DataFrame, path: str) -> None:
    """Labels by tree, sorted within files, so that a tree's labels are pruned to and skipped through."""
    labels.repartition("tree_id").sortWithinPartitions("tree_id", "v", "anc").write.mode("overwrite").partitionBy("tree_id").parquet(path)


def load_index(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)
