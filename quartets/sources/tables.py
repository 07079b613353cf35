"""Readers of the given tables, the shared folder and writers of matrices."""

from __future__ import annotations

import contextlib
import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_path(spark: SparkSession) -> str:
    """A new path in the folder that driver and executors share; only a local master may do without spark.checkpoint.dir."""
    sc = spark.sparkContext
    top = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if top is None:
        if not re.match(r"local(\[|$)", sc.master):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp())
        top = sc.getCheckpointDir()
    return f"{top}/t{uuid.uuid4().hex}"


def kept(df: DataFrame, *old: DataFrame) -> DataFrame:
    """df as a Parquet table in the shared folder, in place of its lineage; tables of ``old`` are removed."""
    spark, path = df.sparkSession, scratch_path(df.sparkSession)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._kept_at = path
    for t in old:
        if gone := t.__dict__.get("_kept_at"):
            at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(gone)
            at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
    return out


@contextlib.contextmanager
def shuffles_removed(spark: SparkSession):
    """Shuffle files of the queries within are removed as each ends, not when the driver's memory is next cleaned."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    old = spark.conf.get(key, None)
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.unset(key) if old is None else spark.conf.set(key, old)


def write_matrix(matrix: DataFrame, path: str, *, block: int = 256) -> None:
    """A matrix (i, j, v) as Parquet by row block, so that reads of a block range are pruned."""
    from pyspark.sql import functions as F

    matrix.withColumn("row_block", F.floor(F.col("i") / block).cast("int")).repartition("row_block").write.partitionBy("row_block").mode("overwrite").parquet(path)
