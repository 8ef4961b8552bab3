"""Readers of tables and edge lists, writers of blocks and ranks, and tables in the shared folder."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chronorank.schemas import EVENT


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_events(spark: SparkSession, path: str, fmt: str = "parquet", **options) -> DataFrame:
    """An event log with columns src, dst, ts from parquet, orc, json, csv or jdbc; text formats are read with the fixed
    schema and stop at the first bad line unless ``mode`` says otherwise."""
    reader = spark.read.format(fmt).options(**options)
    if fmt in ("csv", "json"):
        reader = reader.schema(EVENT).option("mode", options.get("mode", "FAILFAST"))
    return reader.load(path).select("src", "dst", "ts")


def read_edge_list(spark: SparkSession, path: str, sep: str = "\t", comment: str = "#") -> DataFrame:
    """Lines of ``u v t``, the usual public form of interaction logs."""
    return read_events(spark, path, "csv", sep=sep, comment=comment)


def inline_events(spark: SparkSession, rows) -> DataFrame:
    return spark.createDataFrame(rows, EVENT)


def write_event_store(events: DataFrame, path: str, bucket: int) -> None:
    """Partition a log by time bucket and sort inside, so that a window reads its own slice only."""
    dealt = events.withColumn("bucket", F.expr(f"ts div {bucket}")).repartition("bucket").sortWithinPartitions("ts")
    dealt.write.mode("overwrite").partitionBy("bucket").parquet(path)


def read_event_slice(spark: SparkSession, path: str, bucket: int, t_lo: int, t_hi: int) -> DataFrame:
    return spark.read.parquet(path).where(F.col("bucket").between(t_lo // bucket, t_hi // bucket) & F.col("ts").between(t_lo, t_hi)).select("src", "dst", "ts")


def write_blocks(blocks: DataFrame, path: str) -> None:
    blocks.repartition("block", "src").sortWithinPartitions("block", "src", "dst").write.mode("overwrite").partitionBy("block").parquet(path)


def read_blocks(spark: SparkSession, path: str, blocks: list[int] | None = None) -> DataFrame:
    """A block store, or the folders of some blocks only."""
    df = spark.read.parquet(path)
    return df.where(F.col("block").isin(blocks)) if blocks is not None else df


def write_ranks(ranks: DataFrame, path: str, fmt: str = "parquet") -> None:
    """One folder per window; writing the same windows again replaces them only."""
    ranks.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("win").format(fmt).save(path)


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; a local session without it gets a folder of its own."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        root = getattr(shared_dir, "local", None) or tempfile.mkdtemp(prefix="chronorank-")
        shared_dir.local = root
    return root.rstrip("/")


def unpin(df: DataFrame | None) -> None:
    """Delete the files behind a table of ``pin`` that no later plan reads."""
    if df is None:
        return
    spark = df.sparkSession
    for name in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        if "/pinned/" in name:
            path = spark._jvm.org.apache.hadoop.fs.Path(name)
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def pin(df: DataFrame) -> DataFrame:
    """Cut lineage by a table in the shared folder; lost executors then cost nothing that was pinned."""
    path = f"{shared_dir(df.sparkSession)}/pinned/{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def pin_buckets(df: DataFrame, parts: int, *keys: str) -> DataFrame:
    """As ``pin``, as a table whose rows lie in ``parts`` by the hash of ``keys``: joins and sums on them need no exchange."""
    spark, name = df.sparkSession, f"pinned_{uuid.uuid4().hex}"
    df.write.bucketBy(parts, *keys).option("path", f"{shared_dir(spark)}/pinned/{name}").saveAsTable(name)
    return spark.table(name)


def drop_buckets(df: DataFrame | None) -> None:
    """Forget a table of ``pin_buckets`` and delete its files."""
    if df is None:
        return
    spark = df.sparkSession
    names = {x.group(0) for f in df.inputFiles() if (x := re.search("pinned_[0-9a-f]{32}", f))}
    unpin(df)
    for name in names:
        spark.sql(f"drop table if exists {name}")
