"""What the training-data operators share: tables, text buffers, checkpoints."""

from __future__ import annotations

import re
import tempfile
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows that go to a Python worker at once; texts are kilobytes, so this bounds a batch to some MB.
ARROW_ROWS = 250
ARROW_BYTES = 8 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def small_batches(spark: SparkSession, rows: int = ARROW_ROWS) -> None:
    """Batches for Python workers that hold long texts; a plan takes the setting that holds when it runs, so it stays."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(ARROW_BYTES))


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir; only a local master may do without."""
    sc = spark.sparkContext
    at = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if at is None:
        if not re.match(r"local(\[|$)", sc.master):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp())
        at = sc.getCheckpointDir()
    return at


def stored(df: DataFrame, *old: DataFrame) -> DataFrame:
    """df as a Parquet table in the shared folder, in place of its lineage; tables of ``old`` are removed.

    Lost executors lose nothing. Shuffle files of a finished job stay until the driver's JVM collects what
    refers to them, so it is asked to: disk holds the tables in use and the shuffles of one job.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._stored_at = path
    release(*old)
    spark.sparkContext._jvm.System.gc()
    return out


def bucketed(df: DataFrame, key: str, deal: bool = False) -> DataFrame:
    """stored(df) in buckets by a key, as many as shuffles have partitions: joins by the key don't shuffle it again.

    ``deal`` shuffles df by the key first, where no aggregation has: a task then writes one file.
    """
    spark = df.sparkSession
    if deal:
        df = df.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), key)
    name = f"stored_{uuid.uuid4().hex}"
    path = f"{shared_folder(spark)}/{name}"
    df.write.bucketBy(int(spark.conf.get("spark.sql.shuffle.partitions")), key).option("path", path).option("compression", "zstd").saveAsTable(name)
    out = spark.table(name)
    out._stored_at, out._stored_as = path, name
    spark.sparkContext._jvm.System.gc()
    return out


def release(*tables: DataFrame) -> None:
    """Removes tables that stored() or bucketed() has written; others are left alone."""
    for t in tables:
        if name := t.__dict__.get("_stored_as"):
            t.sparkSession.sql(f"DROP TABLE IF EXISTS {name}")
        if path := t.__dict__.get("_stored_at"):
            at = t.sparkSession.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(t.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def fresh(names, *wanted: str) -> list[str]:
    """The wanted column names, changed where the input has such a column in any case."""
    taken, out = {n.lower() for n in names}, []
    for name in wanted:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def split_join(left: DataFrame, right: DataFrame, key: str, how: str = "inner") -> DataFrame:
    """left.join(right, key, how) whose skewed partitions can be divided.

    A join that takes over the exchange of an aggregation below it can't be split; a second key that is
    computed from the first gives the join exchanges of its own.
    """
    other = right.withColumnRenamed(key, "_other")
    out = left.join(other, (F.col(key) == F.col("_other")) & (F.xxhash64(key) == F.xxhash64("_other")), how)
    return out if how == "left_semi" else out.drop("_other")


def utf8(column: pa.Array) -> tuple[bytes, np.ndarray]:
    """The UTF-8 bytes of a batch of texts and the n + 1 offsets into them; nulls count as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, "" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    at = np.frombuffer(column.buffers()[1], np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    if not len(at):
        return b"", np.zeros(1, np.int64)
    data = column.buffers()[2]
    raw = data.slice(at[0], at[-1] - at[0]).to_pybytes() if data is not None and at[-1] > at[0] else b""
    return raw, at - at[0]


#: A-Z fall to a-z, digits and every byte of a non-ASCII character stay, all else becomes a blank:
#: splitting on blanks then yields the words [^\x00-\x2F\x3A-\x60\x7B-\x7F]+ of the lower-cased text.
WORD_BYTES = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))
WORDS_JAVA = "[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+"


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit integers (the finaliser of splitmix64)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x
