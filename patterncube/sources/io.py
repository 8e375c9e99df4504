"""Reading and writing tables; formats with explicit schemas."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType


def table(spark: SparkSession, sf_dir: str, name: str, cols: Sequence[str] | None = None) -> DataFrame:
    """A Parquet table; only the given columns are read."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def read(spark: SparkSession, fmt: str, path: str, schema: StructType | str | None = None, **options: str) -> DataFrame:
    """Any built-in format; schemas are given, not inferred, for text formats."""
    if fmt in ("csv", "json") and schema is None:
        raise ValueError("text formats need a schema")
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def write(df: DataFrame, fmt: str, path: str, partition_by: Sequence[str] = (), mode: str = "overwrite", **options: str) -> str:
    """Write and return the path; with ``partition_by`` only the partitions at hand are replaced."""
    out = df.write.format(fmt).mode(mode).options(**options)
    if partition_by:
        out = out.partitionBy(*partition_by).option("partitionOverwriteMode", "dynamic")
    out.save(path)
    return path


def write_bucketed(df: DataFrame, name: str, by: str, buckets: int, path: str | None = None) -> str:
    """A table bucketed and sorted by a key, for joins without a shuffle; ``path`` keeps its files out of the warehouse."""
    out = df.write.format("parquet").mode("overwrite").bucketBy(buckets, by).sortBy(by)
    (out.option("path", path) if path else out).saveAsTable(name)
    return name


def shared_folder(spark: SparkSession) -> str:
    """The folder that the session names in spark.checkpoint.dir or has set as its checkpoint folder.

    A temporary one only where none is named and driver and executors are one
    process; on a cluster without one this is an error.
    """
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not named:
        if not sc.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        named = tempfile.mkdtemp(prefix="shared-")
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(named)
    return named


def shared(spark: SparkSession, name: str) -> str:
    """A new path below the shared folder."""
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


def cut_lineage(df: DataFrame) -> DataFrame:
    """A reliable checkpoint in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def kafka(spark: SparkSession, servers: str, topic: str, stream: bool = False, **options: str) -> DataFrame:
    """Pass-through to the Kafka source (needs its package on the class path); values as strings."""
    reader = spark.readStream if stream else spark.read
    raw = reader.format("kafka").options(**{"kafka.bootstrap.servers": servers, "subscribe": topic, **options}).load()
    return raw.selectExpr("cast(key as string) as key", "cast(value as string) as value", "topic", "partition", "offset", "timestamp")


def jdbc(spark: SparkSession, url: str, dbtable: str, **options: str) -> DataFrame:
    """Pass-through to the JDBC source (needs a driver on the class path)."""
    return spark.read.format("jdbc").options(url=url, dbtable=dbtable, **options).load()
