"""Table access and shared storage for the training-data operators."""

from __future__ import annotations

import os
import uuid

from pyspark.sql import DataFrame, SparkSession

from redundancy_lens.shipping import ship

#: Python workers start several native thread pools; one thread a task is what Spark schedules for.
os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
os.environ.setdefault("RAYON_NUM_THREADS", "1")


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ship(spark).read.parquet(f"{sf_dir}/documents.parquet")


def shared_root(spark: SparkSession) -> str:
    """The folder all machines see: ``spark.checkpoint.dir``, or a folder in the temp area when unset (tests on one machine)."""
    return (spark.conf.get("spark.checkpoint.dir", None) or "file:///tmp/checkpoints").rstrip("/")


def lighten() -> None:
    """Give back what other operators remember in this worker process, and memory that is free but still held."""
    import ctypes
    import sys

    import pyarrow as pa

    for name in ("piece_ids", "byte_bpe"):
        for coder in getattr(sys.modules.get(f"redundancy_lens.llm.{name}"), "_LOADED", {}).values():
            coder.new, coder.old = {}, {}
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


#: Folders named so far, in order.
MADE: list[str] = []


def shared_path(spark: SparkSession, label: str) -> str:
    """A fresh folder name in the shared area."""
    MADE.append(f"{shared_root(spark)}/{label}-{uuid.uuid4().hex}")
    return MADE[-1]


def materialise(df: DataFrame, label: str, compression: str = "zstd") -> DataFrame:
    """Write a frame to the shared folder and read it back: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = shared_path(spark, label)
    df.write.option("compression", compression).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def drop_shared(spark: SparkSession, path: str) -> None:
    """Remove a folder made by :func:`shared_path`."""
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def drop_all_but_last(spark: SparkSession, since: int) -> None:
    """Remove the folders made from number ``since`` on, but for the last: what is left of finished steps once their result is written."""
    for path in MADE[since:-1]:
        drop_shared(spark, path)
    del MADE[since:-1]


def free_name(df: DataFrame, stem: str) -> str:
    """A column name that no input column has, whatever its case."""
    taken = {c.lower() for c in df.columns}
    name = stem
    while name.lower() in taken:
        name += "_"
    return name


def text_bytes(df: DataFrame, column: str = "text") -> int:
    """Characters of all texts: the exact size that partition counts follow."""
    from pyspark.sql import functions as F

    return int(df.agg(F.coalesce(F.sum(F.length(F.col(column)).cast("long")), F.lit(0)).alias("n")).first()["n"])
