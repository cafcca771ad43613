"""Reading the given tables, and tables on shared storage that cut lineage and survive lost executors."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own: list[str] = []


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """One of the given tables; columns and filters named later reach the Parquet scan."""
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The session's ``spark.checkpoint.dir``; a temporary folder only on a single machine that names none."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise ValueError("spark.checkpoint.dir must name a shared folder on a cluster")
    if not _own:
        _own.append(tempfile.mkdtemp(prefix="disttrain-"))
        atexit.register(shutil.rmtree, _own[0], ignore_errors=True)
    return "file://" + _own[0]


def settle(df: DataFrame, arrow_rows: int = 1000, arrow_bytes: int = 16 << 20) -> DataFrame:
    """``df`` written once to the shared folder and read from there.

    Later steps see one fixed set of rows however often tasks are retried.  While it runs, Python
    workers get batches of bounded rows and bytes, which bounds their memory.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/settled-{uuid.uuid4().hex}"
    limits = {"spark.sql.execution.arrow.maxRecordsPerBatch": arrow_rows, "spark.sql.execution.arrow.maxBytesPerBatch": arrow_bytes}
    before = {k: spark.conf.get(k) for k in limits}
    for k, v in limits.items():
        held = int(before[k].rstrip("bB"))
        spark.conf.set(k, str(min(v, held) if held > 0 else v))
    try:
        df.write.parquet(path)
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
    out = spark.read.schema(df.schema).parquet(path)
    out.settled_at = path
    return out


def discard(*tables: DataFrame) -> None:
    """Deletes settled tables that nothing will read again; other tables are left alone."""
    for df in tables:
        path = getattr(df, "settled_at", None)
        if path:
            jvm = df.sparkSession._jvm
            place = jvm.org.apache.hadoop.fs.Path(path)
            place.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(place, True)


def save_bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """``df`` as a table of the warehouse, bucketed and sorted by ``key``: joins and sums by that key then need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)
