"""Tables in the shared folder, and small helpers that every operator uses."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
import time
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, from ``spark.checkpoint.dir``.

    Only a local session may run without the setting; a folder of its own is made then.
    """
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        root = getattr(shared_dir, "local", None) or tempfile.mkdtemp(prefix="chronorank-")
        shared_dir.local = root
    return root.rstrip("/")


def new_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/chronorank/{tag}-{uuid.uuid4().hex[:12]}"


def materialize(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = new_path(spark, tag)
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def drop(df: DataFrame) -> None:
    """Delete the files behind a table of ``materialize`` once no later plan reads it."""
    spark = df.sparkSession
    for name in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        if "/chronorank/" in name:
            path = spark._jvm.org.apache.hadoop.fs.Path(name)
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def pick(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Only the two columns an operator reads, so that other columns can't clash with its own."""
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))


def slices(batches, rows: int):
    """Record batches of at most ``rows`` rows; at the end of the task, freed memory goes back to the system, since idle
    workers share their executor's memory with the next stage."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def texts(batch: pa.RecordBatch, column: str = "text") -> list[bytes]:
    """UTF-8 bytes of a string column; null is empty."""
    return [x or b"" for x in batch.column(column).cast(pa.binary()).to_pylist()]


def listed(column: pa.Array) -> list:
    """As ``to_pylist`` of a column of strings or integers without nulls, in a fraction of its time."""
    return column.to_numpy(zero_copy_only=False).tolist()


def tidy(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of plans that are done: it does so when the driver collects its garbage."""
    gc.collect()
    spark._jvm.System.gc()
    time.sleep(0.3)  # its cleaner works in the background


def numbered(docs: DataFrame, id_col: str, name: str = "row") -> DataFrame:
    """``docs`` with a long column that names each row and holds in every later read.

    Integer ids that are unique and never null serve as they are; otherwise rows are numbered and written once.
    """
    if docs.schema[id_col].dataType.typeName() in ("long", "integer"):
        if docs.groupBy(F.col(id_col).alias("id")).agg(F.count("*").alias("n")).where("n > 1 or id is null").isEmpty():
            return docs.withColumn(name, F.col(id_col).cast("long"))
    return materialize(docs.withColumn(name, F.monotonically_increasing_id()), "numbered")


def checked_rows(df: DataFrame, bound: int, what: str) -> list:
    """Collect a table whose size is bounded by a parameter; raise beyond the bound."""
    rows = df.limit(bound + 1).collect()
    if len(rows) > bound:
        raise ValueError(f"{what}: more than {bound} rows; raise the bound or split the input")
    return rows
