"""Reading tables and file streams; writing points, weights and retained cells."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A Parquet table; naming columns keeps the scan narrow even before Python nodes."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """`events` with a real timestamp, as watermarks need one."""
    return table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def read_any(spark: SparkSession, path: str, kind: str, schema: str | None = None, **options: str) -> DataFrame:
    """CSV, JSON, text, ORC or Parquet; a schema avoids a pass for inference."""
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def stream_table(spark: SparkSession, path: str, like: DataFrame, files_per_step: int = 1) -> DataFrame:
    """A file stream: with one file a trigger, a file is a timestep."""
    return spark.readStream.schema(like.schema).option("maxFilesPerTrigger", files_per_step).parquet(path)


def shared_folder(spark: SparkSession) -> str:
    """Where all executors can write; a temporary folder only if none is configured."""
    import tempfile

    folder = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not folder:
        known = spark.sparkContext._jsc.sc().getCheckpointDir()
        folder = known.get() if known.isDefined() else None
    if not folder:
        folder = tempfile.mkdtemp(prefix="streamsel-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder.rstrip("/")


def written(df: DataFrame, name: str, by: str | None = None) -> DataFrame:
    """Cut lineage with a written table in the shared folder."""
    path = f"{shared_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    (df.write.partitionBy(by) if by else df.write).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def forget(spark: SparkSession, path: str) -> None:
    """Delete a folder that `written` or a run of its own has made."""
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def overwrite_steps(df: DataFrame, path: str) -> None:
    """Replace only the timesteps that `df` holds, so that a replayed step is written once."""
    df.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("t").parquet(path)
