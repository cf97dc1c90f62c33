"""What the operators share: reading, cutting lineage, row keys and Arrow batches."""

from __future__ import annotations

import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words are runs of anything but the six ASCII white-space characters.
SPACES = r"[\x20\x09-\x0D]+"


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a temporary one only in local mode without a configured one (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        known = spark.sparkContext._jsc.sc().getCheckpointDir()
        if known.isEmpty():
            if not spark.sparkContext.master.startswith("local["):
                raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="tailaudit-"))
            known = spark.sparkContext._jsc.sc().getCheckpointDir()
        found = known.get()
    return found.rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """The same rows read back from Parquet in the shared folder: short lineage that outlives executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/cut-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def drop_cut(df: DataFrame) -> None:
    """Deletes the files behind a frame that `cut` returned and that nothing reads any more."""
    spark = df.sparkSession
    for name in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        path = spark._jvm.org.apache.hadoop.fs.Path(name)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def release(spark: SparkSession) -> None:
    """Lets Spark delete the shuffle files of frames that are no longer referenced."""
    gc.collect()
    spark._jvm.System.gc()


def trim() -> None:
    """Gives memory that a Python worker has freed back to the system, as workers live on between tasks."""
    import ctypes

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):
        pass  # another C library; nothing to give back


def row_key(*columns: str) -> Column:
    """A 64-bit key of a row's content. Rows that agree in these columns share it, and share every result too."""
    return F.xxhash64(*columns)


def zero_if_null(text: Column) -> Column:
    return F.coalesce(text, F.lit(""))


def in_arrow(df: DataFrame, schema: str, function: Callable[[pa.RecordBatch], Iterator[pa.RecordBatch]], most: int = 4 << 20) -> DataFrame:
    """mapInArrow over slices of at most about `most` bytes (or one row), so that memory stays bounded."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            step = max(1, int(batch.num_rows * most / max(most, batch.nbytes)))
            for at in range(0, batch.num_rows, step):
                yield from function(batch.slice(at, step))
        trim()

    return df.mapInArrow(run, schema)
