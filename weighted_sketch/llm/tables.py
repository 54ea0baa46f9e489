"""Tables in the folder that the driver and all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; a local one only where that is unset and all work is done in this process, as in tests."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        master = spark.sparkContext.master
        if master != "local" and not master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir is not set: executors and driver share no folder for written tables")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="shared-"))
        folder = spark.sparkContext.getCheckpointDir()
    return folder.rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex}"


def saved(df: DataFrame, name: str, codec: str | None = None) -> DataFrame:
    """df as a written table: its lineage ends here, and lost executors take nothing with them."""
    spark = df.sparkSession
    path = new_path(spark, name)
    writer = df.write.option("compression", codec) if codec else df.write
    writer.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.written_path = path
    return out


def discard(df: DataFrame) -> None:
    """Delete a table that `saved` has written, once nothing reads it any more."""
    _delete(df.sparkSession, df.written_path)


def _delete(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def free_name(df: DataFrame, stem: str) -> str:
    """A column name that df does not have."""
    have = {c.lower() for c in df.columns}
    while stem.lower() in have:
        stem = f"_{stem}"
    return stem


def hashed_sample(df: DataFrame, key: str, limit: int) -> DataFrame:
    """About `limit` rows with the smallest hashes of a key, all rows where there are fewer; each task decides on its own rows."""
    n = df.select(key).count()
    if n <= limit:
        return df
    return df.where(F.pmod(F.xxhash64(F.col(key)), F.lit(1 << 31)) < int(limit / n * (1 << 31)))


def release(spark: SparkSession) -> None:
    """Delete all tables that this application has written to the shared folder."""
    _delete(spark, f"{shared_dir(spark)}/{spark.sparkContext.applicationId}")
