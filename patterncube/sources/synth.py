"""Synthetic sequences: N, mean length L, domain M, skew beta (an extension; the source's generator is not described)."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.columns import unit_hash


def power_law(domain: int, beta: float) -> list[float]:
    """Where the unit interval is cut so that the k-th of ``domain`` parts has a share proportional to k ** -beta."""
    weight = [1.0 / (k + 1) ** beta for k in range(domain)]
    cuts, run = [], 0.0
    for w in weight[:-1]:
        run += w / sum(weight)
        cuts.append(run)
    return cuts


def part_of(r: Column, cuts: list[float], low: int = 0) -> Column:
    """The number (from 0) of the part that holds r, by bisection; null for null."""
    if not cuts:
        return F.when(r.isNotNull(), F.lit(low))
    mid = len(cuts) // 2
    return F.when(r < cuts[mid], part_of(r, cuts[:mid], low)).otherwise(part_of(r, cuts[mid + 1 :], low + mid + 1))


def classes(seqs: DataFrame, domain: int, beta: float) -> DataFrame:
    """Sequences of draws in [0, 1) as sequences of symbols by a power law; a null stays one."""
    cuts = power_law(domain, beta)
    return seqs.withColumn("syms", F.transform("syms", lambda r: part_of(r, cuts)))


def generate(spark: SparkSession, n: int, mean_length: int = 300, domain: int = 100, beta: float = 0.5, seed: int = 7, partitions: int | None = None, kind: str = "xxhash64") -> DataFrame:
    """Array form. Lengths spread evenly around the mean; symbols follow a power law of exponent beta, all from hashes, so any partitioning gives the same rows.

    With ``kind`` md5 other engines can recompute the rows.
    """
    cuts = F.array(*[F.lit(b) for b in power_law(domain, beta)])
    ids = spark.range(0, n, 1, partitions) if partitions else spark.range(n)
    length = (F.lit(mean_length // 2) + F.floor(unit_hash(F.col("id"), seed, kind) * (mean_length + 1))).cast("int")
    draw = lambda i: unit_hash(F.struct(F.col("id"), i) if kind == "xxhash64" else F.concat_ws("/", F.col("id").cast("string"), i.cast("string")), seed + 1, kind)

    def symbol(i):
        start = F.struct(F.lit(0).alias("lo"), F.lit(domain - 1).alias("hi"), draw(i).alias("r"))
        step = lambda a, _: F.when(
            a["lo"] >= a["hi"], a
        ).otherwise(
            F.when(F.get(cuts, F.floor((a["lo"] + a["hi"]) / 2).cast("int")) > a["r"], F.struct(a["lo"].alias("lo"), F.floor((a["lo"] + a["hi"]) / 2).cast("int").alias("hi"), a["r"].alias("r"))).otherwise(
                F.struct((F.floor((a["lo"] + a["hi"]) / 2) + 1).cast("int").alias("lo"), a["hi"].alias("hi"), a["r"].alias("r"))
            )
        )
        rounds = F.array(*[F.lit(k) for k in range(max(1, domain.bit_length() + 1))])
        return F.aggregate(rounds, start, step, lambda a: a["lo"])

    return ids.select(F.col("id").alias("sid"), unit_hash(F.col("id"), 42, kind).alias("u"), F.transform(F.sequence(F.lit(1), length), symbol).alias("syms"), F.lit(1).alias("measure"))


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def generate_returns(spark: SparkSession, n: int, mean_length: int = 300, domain: int = 100, beta: float = 0.5, returning: float = 0.3, reach: int = 3, seed: int = 7, partitions: int | None = None, rows: int = 4_096) -> DataFrame:
    """Array form of sequences with returns: an event repeats one of the last ``reach`` with probability ``returning``, else is drawn by a power law.

    Made in Arrow batches for large sizes. Draws are hashes of sequence and place (in
    steps of 1/65536), so any partitioning gives the same rows. Symbols are bytes.
    """
    if not 0 < domain <= 127 or not 0 <= returning < 1:
        raise ValueError("symbols are bytes, and some events must be new")
    weight = 1.0 / np.arange(1, domain + 1) ** beta
    symbol = np.searchsorted(np.cumsum(weight) / weight.sum(), (np.arange(1 << 16) + 0.5) / (1 << 16)).clip(0, domain - 1).astype(np.int8)
    half = mean_length // 2

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            for lo in range(0, batch.num_rows, rows):
                ids = batch.column("id").slice(lo, rows).to_numpy()
                own = _mixed(ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed))
                size = (half + (own >> np.uint64(20)) % np.uint64(mean_length + 1)).astype(np.int64)
                ends = np.cumsum(size)
                place = np.arange(ends[-1]) - np.repeat(ends - size, size)
                h = _mixed(np.repeat(own, size) + (place.astype(np.uint64) + np.uint64(1)) * np.uint64(0xD6E8FEB86659FD93))
                drawn = symbol[(h & np.uint64(0xFFFF)).astype(np.int64)]
                back = 1 + ((h >> np.uint64(32)) % np.uint64(reach)).astype(np.int64)
                copies = ((h >> np.uint64(16)) & np.uint64(0xFFFF)) < np.uint64(round(returning * (1 << 16)))
                source = np.arange(len(place)) - np.where(copies & (place >= back), back, 0)
                while True:  # a copy of a copy is a copy of its source
                    further = source[source]
                    if (further == source).all():
                        break
                    source = further
                syms = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], ends)).astype(np.int32)), pa.array(drawn[source]))
                yield pa.RecordBatch.from_arrays([pa.array(ids), syms], names=["sid", "syms"])

    ids = spark.range(0, n, 1, partitions) if partitions else spark.range(n)
    made = ids.mapInArrow(run, "sid long, syms array<tinyint>")
    return made.select("sid", unit_hash(F.col("sid"), 42).alias("u"), "syms", F.lit(1).alias("measure"))
