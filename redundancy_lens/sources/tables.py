"""Sources and sinks."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register_views(spark: SparkSession, sf_dir: str, names: list[str] | None = None) -> None:
    for name in names or TABLES:
        load(spark, sf_dir, name).createOrReplaceTempView(name)


def read_relation(spark: SparkSession, path: str, fmt: str, schema: str | None = None, **options: str) -> DataFrame:
    """Any file source; CSV has a header and its types are inferred unless a schema is given."""
    reader = spark.read.format(fmt).options(**({"header": "true"} if fmt == "csv" else {}), **options)
    if schema:
        reader = reader.schema(schema)
    elif fmt == "csv":
        reader = reader.option("inferSchema", "true")
    return reader.load(path)


def integrate(frames: list[DataFrame], mappings: list[dict[str, str]] | None = None) -> DataFrame:
    """Sources renamed to one target schema and put together; what a source lacks is NULL."""
    out = None
    for df, names in zip(frames, mappings or [{}] * len(frames), strict=True):
        mapped = df.select(*(F.expr(expr).alias(target) for target, expr in names.items())) if names else df
        out = mapped if out is None else out.unionByName(mapped, allowMissingColumns=True)
    return out


def shared_folder(spark: SparkSession, label: str) -> str:
    root = spark.conf.get("spark.checkpoint.dir", None) or "file:///tmp/checkpoints"
    return f"{root.rstrip('/')}/{label}-{uuid.uuid4().hex}"


def kept(df: DataFrame, label: str) -> DataFrame:
    """Written to the shared folder and read back: lineage is cut and lost executors do no harm."""
    path = shared_folder(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def write_parts(df: DataFrame, path: str, part: str = "part_id") -> None:
    """One folder a horizontal part; later studies of a part read only its folder."""
    df.repartition(part).write.mode("overwrite").partitionBy(part).parquet(path)


def read_part(spark: SparkSession, path: str, part_id: int, part: str = "part_id") -> DataFrame:
    return spark.read.parquet(path).where(F.col(part) == part_id)


def save_summaries(long: DataFrame, path: str) -> None:
    long.write.mode("overwrite").parquet(path)


def load_summaries(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def project(df: DataFrame, attrs: list[str], distinct: bool = False) -> DataFrame:
    out = df.select(*attrs)
    return out.distinct() if distinct else out


def where_equal(df: DataFrame, attr: str, value: object) -> DataFrame:
    """NULL-safe equality, pushed to the scan where the source can."""
    return df.where(F.col(attr).eqNullSafe(F.lit(value)))


def hash_sample(df: DataFrame, key: str, one_in: int) -> DataFrame:
    """A repeatable sample by key hash, for refuting and drilling down only."""
    return df.where(F.pmod(F.xxhash64(key), F.lit(one_in)) == 0)
