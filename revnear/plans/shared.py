"""Reading the input tables and cutting lineage through the cluster's shared folder."""

from __future__ import annotations

import atexit
import contextlib
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

SETTING = "spark.checkpoint.dir"
BATCH = "spark.sql.execution.arrow.maxBytesPerBatch"


def shared_dir(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir; where that is unset (tests), a temporary one of this process.

    Only a local master may go without the setting: on a cluster a machine's own folder would lose data.
    """
    named = spark.conf.get(SETTING, None) or spark.sparkContext.getConf().get(SETTING)
    if named:
        return named.rstrip("/")
    master = spark.sparkContext.master
    if not (master == "local" or master.startswith("local[")):
        raise ValueError(f"{SETTING} must name a folder that all executors of {master} share")
    own = getattr(shared_dir, "own", None)
    if own is None:
        own = shared_dir.own = tempfile.mkdtemp(prefix="revnear-")
        atexit.register(shutil.rmtree, own, ignore_errors=True)
    return f"file://{own}"


def new_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/revnear/{spark.sparkContext.applicationId}/{tag}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write df as Parquet in the shared folder and read it back: later stages survive lost executors."""
    spark = df.sparkSession
    path = new_path(spark, tag)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def load(spark: SparkSession, sf_dir: str, table: str, *columns: str) -> DataFrame:
    """The table's Parquet, cut to the named columns."""
    df = spark.read.parquet(f"{sf_dir}/{table}.parquet")
    return df.select(*columns) if columns else df


@contextlib.contextmanager
def small_batches(spark: SparkSession, size: str = "4m"):
    """Meanwhile rows go to Python in batches of about that size, not of 10,000 rows however long their texts are. Only
    what is written within has them; the setting is put back."""
    before = spark.conf.get(BATCH, None)
    spark.conf.set(BATCH, size)
    try:
        yield
    finally:
        spark.conf.unset(BATCH) if before is None else spark.conf.set(BATCH, before)
