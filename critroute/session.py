"""Scratch tables in the folder that the driver and all executors share."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_made: dict[str, SparkSession] = {}


def scratch_root(spark: SparkSession) -> str:
    """The cluster's shared scratch folder; a temporary one only where none is named."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a shared folder")
    own = tempfile.mkdtemp(prefix="scratch-")
    spark.conf.set("spark.checkpoint.dir", own)
    return own


def staged(df: DataFrame, label: str) -> DataFrame:
    """``df`` written once to the shared scratch folder and read again; cuts the lineage of loops."""
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _made[path] = spark
    table = spark.read.schema(df.schema).parquet(path)
    table._scratch_path = path
    return table


def _remove(path: str) -> None:
    spark = _made.pop(path)
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def freed(*tables: DataFrame | None) -> None:
    """Remove staged tables that nothing reads any more; tables not made by ``staged`` are left alone."""
    for table in tables:
        path = getattr(table, "_scratch_path", None)
        if path in _made:
            _remove(path)


@atexit.register
def _sweep() -> None:
    """Remove this driver's scratch tables when it ends."""
    for path in list(_made):
        try:
            _remove(path)
        except Exception:  # noqa: BLE001  the session may be gone; the folder's owner sweeps it then
            return
