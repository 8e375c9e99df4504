"""General operators around the methods: as-of and band joins, chunked frames, small conveniences."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def asof_last(left: DataFrame, right: DataFrame, by: str, on: str, tie: str, value: str) -> DataFrame:
    """Each left row with the value of the last right row of the same key at or before it.

    Both sides are united and one window runs over each key: no pairs are made. At
    equal times right rows count as before left ones.
    """
    l = left.select(by, on, F.lit(1).alias("_side"), F.col(tie).alias("_tie"), F.lit(None).cast(right.schema[value].dataType).alias("_v"))
    r = right.select(by, on, F.lit(0).alias("_side"), F.col(tie).alias("_tie"), F.col(value).alias("_v"))
    w = Window.partitionBy(by).orderBy(on, "_side", "_tie").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = l.unionByName(r).withColumn("_last", F.last("_v", ignorenulls=True).over(w))
    return out.where("_side = 1").select(by, on, F.col("_tie").alias(tie), F.col("_last").alias(value))


def band_join(left: DataFrame, right: DataFrame, by: str, on: str, width_seconds: int) -> DataFrame:
    """Pairs of the same key at most so many seconds apart: an equi join on key and time bucket, each right row in three buckets."""
    bucket = lambda c: F.floor(F.unix_timestamp(c) / width_seconds)
    near = right.select(*[F.col(c).alias(f"r_{c}") for c in right.columns]).withColumn("_b", F.explode(F.array(*[bucket(F.col(f"r_{on}")) + k for k in (-1, 0, 1)])))
    held = left.withColumn("_b", bucket(F.col(on)))
    gap = F.abs(F.unix_timestamp(on) - F.unix_timestamp(f"r_{on}"))
    return held.join(near, (held[by] == near[f"r_{by}"]) & (held["_b"] == near["_b"])).where(gap <= width_seconds).drop("_b")


def interval_join(points: DataFrame, spans: DataFrame, by: str, at: str, start: str, end: str) -> DataFrame:
    """Points inside spans (both ends included) of the same key."""
    s = spans.withColumnRenamed(by, "_by")
    return points.join(s, (points[by] == s["_by"]) & points[at].between(s[start], s[end])).drop("_by")


def sessions(events: DataFrame, by: str, on: str, gap_seconds: int) -> DataFrame:
    """(by, session, start, end, n): runs of a key's events with no gap over the given one."""
    w = Window.partitionBy(by).orderBy(on)
    new = (F.unix_timestamp(on) - F.unix_timestamp(F.lag(on).over(w)) > gap_seconds).cast("int")
    marked = events.withColumn("session", F.sum(F.coalesce(new, F.lit(0))).over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    return marked.groupBy(by, "session").agg(F.min(on).alias("start"), F.max(on).alias("end"), F.count("*").alias("n"))


def salted_count(df: DataFrame, keys: list[str], salts: int = 16) -> DataFrame:
    """Distinct rows per key in two steps, so that a frequent key is first counted in parts."""
    salt: Column = F.pmod(F.xxhash64(*df.columns), F.lit(salts))
    return df.withColumn("_salt", salt).groupBy(*keys, "_salt").agg(F.count("*").alias("_n")).groupBy(*keys).agg(F.sum("_n").alias("n"))


def topk_per_group(df: DataFrame, group: list[str], order: list[Column], k: int) -> DataFrame:
    return df.withColumn("_rn", F.row_number().over(Window.partitionBy(*group).orderBy(*order))).where(F.col("_rn") <= k).drop("_rn")
