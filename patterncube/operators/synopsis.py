"""The synopsis: a hash sample of whole sequences, nested by rate, readable as a partition prefix."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, StructField, StructType

from ..functions.columns import sample_bucket
from ..template import PatternTemplate
from . import windows


def budget_sequences(memory_bytes: int, mean_sequence_bytes: float) -> int:
    """How many sequences a memory budget holds."""
    return int(memory_bytes // mean_sequence_bytes)


def draw_synopsis(seqs: DataFrame, x: float | None = None, budget: int | None = None, n: int | None = None) -> DataFrame:
    """Sequences whose hash is at most x (= budget / n). A larger rate gives a superset; membership does not depend on partitioning."""
    if x is None:
        x = min(1.0, budget / (n if n is not None else seqs.count()))
    return seqs.where(F.col("u") <= x)


def write_sequences(seqs: DataFrame, path: str) -> str:
    """Array form partitioned by geometric sample bucket, rows ordered by hash inside files."""
    held = seqs.withColumn("ubucket", sample_bucket(F.col("u")))
    held.repartition("ubucket", F.floor(F.col("u") * 1e6) % 64).sortWithinPartitions("ubucket", "u").write.mode("overwrite").partitionBy("ubucket").parquet(path)
    return path


def read_synopsis(spark: SparkSession, path: str, x: float = 1.0, schema: StructType | None = None) -> DataFrame:
    """The sample of rate x from the written form: only buckets that can hold it are read. A known schema (of the sequences) spares a look into the files."""
    deepest = 0 if x >= 1 else min(24, math.floor(-math.log2(x)))
    reader = spark.read if schema is None else spark.read.schema(StructType([*schema.fields, StructField("ubucket", IntegerType())]))
    return reader.parquet(path).where((F.col("ubucket") >= deepest) & (F.col("u") <= x)).drop("ubucket")


def synopsis_cells(synopsis: DataFrame, t: PatternTemplate, chunked: bool = False, physical: str = "rows") -> DataFrame:
    """(bindings, k, u_max): hits and largest hash of each cell; one shuffle after partial aggregation."""
    if physical == "batches" and not chunked:
        return windows.batch_cells(synopsis, t, True).groupBy(*t.columns).agg(F.sum("k").alias("k"), F.max("u_max").alias("u_max"))
    return windows.pattern_rows(synopsis, t, ("sid", "u") if chunked else ("u",), chunked).groupBy(*t.columns).agg(F.count("*").alias("k"), F.max("u").alias("u_max"))


def cells_of_lists(lists: DataFrame, t: PatternTemplate) -> DataFrame:
    """The same from the synopsis' lists: a posting is one sequence of the sample."""
    return lists.groupBy(*t.columns).agg(F.count("*").alias("k"), F.max("u").alias("u_max"))


def smallest(rows: DataFrame, t: PatternTemplate, r: int) -> DataFrame:
    """The rows of the r smallest hashes of each cell."""
    from pyspark.sql import Window

    w = Window.partitionBy(*t.columns).orderBy("u")
    return rows.withColumn("rn", F.row_number().over(w)).where(F.col("rn") <= r).drop("rn")


def rth_smallest(synopsis: DataFrame, t: PatternTemplate, r: int) -> DataFrame:
    """(bindings, k, u_r): the r-th smallest hash of each cell, or the largest where there are fewer hits."""
    rows = smallest(windows.pattern_rows(synopsis, t, ("u",)), t, r)
    return rows.groupBy(*t.columns).agg(F.count("*").alias("k"), F.max("u").alias("u_r"))


class SynopsisCache:
    """Lists of the synopsis, kept in memory up to a number of entries; the least recently used goes first. No list is guaranteed."""

    def __init__(self, synopsis: DataFrame, entries: int = 8):
        self.synopsis, self.entries, self._held = synopsis, entries, {}
        self.hits = self.scans = 0

    def fetch(self, t: PatternTemplate) -> DataFrame:
        from .postings import derive, named, postings_by_scan, within

        if t.domains or t.distinct_bindings:
            return within(self.fetch(PatternTemplate(t.variables)), t)
        key = t.canonical().key()
        if key in self._held:
            self.hits += 1
            source, df = self._held.pop(key)
            self._held[key] = (source, df)
            return named(df, source, t)
        for source, df in list(self._held.values()):
            got = derive(df, source, t)
            if got is not None:
                self.hits += 1
                return got
        self.scans += 1
        df = postings_by_scan(self.synopsis, t).persist()
        self._held[key] = (t, df)
        while len(self._held) > self.entries:
            self._held.pop(next(iter(self._held)))[1].unpersist()
        return df

    def close(self) -> None:
        for _, df in self._held.values():
            df.unpersist()
        self._held.clear()
