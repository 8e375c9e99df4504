"""The index store: materialised postings on shared storage under a byte budget.

The manifest and sizes go through Hadoop's file system, so the store may lie
anywhere Spark can write. The bigram index is always present and never evicted.
"""

from __future__ import annotations

import json
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.postings import derive, index_by_joins, join_lists, named, postings_by_scan, within
from ..template import PatternTemplate

CORE = PatternTemplate(("X", "Y"))


class IndexStore:
    """Postings by template; ``policy`` lru evicts the longest unused, benefit the largest per use."""

    def __init__(self, spark: SparkSession, path: str, byte_budget: int | None = None, policy: str = "lru"):
        if policy not in ("lru", "benefit"):
            raise ValueError(f"unknown policy {policy}")
        self.spark, self.path, self.budget, self.policy = spark, path, byte_budget, policy
        self._fs_path = spark._jvm.org.apache.hadoop.fs.Path
        self._fs = self._fs_path(path).getFileSystem(spark._jsc.hadoopConfiguration())
        self.manifest: dict[str, dict] = self._load()

    def _load(self) -> dict[str, dict]:
        file = self._fs_path(f"{self.path}/manifest.json")
        if not self._fs.exists(file):
            return {}
        return json.loads("\n".join(r.value for r in self.spark.read.text(f"{self.path}/manifest.json").collect()))

    def _save(self) -> None:
        out = self._fs.create(self._fs_path(f"{self.path}/manifest.json"), True)
        out.write(bytearray(json.dumps(self.manifest).encode()))
        out.close()

    def _bytes(self, name: str) -> int:
        path = self._fs_path(f"{self.path}/{name}")
        return self._fs.getContentSummary(path).getLength() if self._fs.exists(path) else 0

    def build_core(self, seqs: DataFrame, buckets: int = 16) -> None:
        """The bigram index, partitioned by a hash of the bigram and ordered by bigram and sid."""
        self._write(CORE, postings_by_scan(seqs, CORE), buckets)

    def admit(self, t: PatternTemplate, postings: DataFrame, buckets: int = 4) -> None:
        """Materialise the postings of a template and evict others while over budget."""
        self._write(t, postings, buckets)
        self.enforce()

    def _write(self, t: PatternTemplate, postings: DataFrame, buckets: int) -> None:
        key = t.canonical().key()
        held = postings.withColumn("bucket", self._bucket(t.columns, buckets))
        parts = F.pmod(F.xxhash64("sid"), F.lit(self.spark.sparkContext.defaultParallelism))  # a frequent pattern's bucket has many writers
        held.repartition("bucket", parts).sortWithinPartitions("bucket", *t.columns, "sid").write.mode("overwrite").partitionBy("bucket").parquet(f"{self.path}/{key}")
        self.manifest[key] = {
            "variables": list(t.variables),
            "bytes": self._bytes(key),
            "buckets": buckets,
            "sizes": {str(b): self._bytes(f"{key}/bucket={b}") for b in range(buckets)},
            "last_used": time.time(),
            "uses": 0,
            "core": key == CORE.canonical().key(),
        }
        self._save()

    @staticmethod
    def _bucket(cols: list[str], buckets: int):
        return F.pmod(F.xxhash64(*cols), F.lit(buckets)).cast("int")

    def enforce(self) -> None:
        """Evict by the policy while over budget; the bigram index stays."""
        rank = {"lru": lambda e: e["last_used"], "benefit": lambda e: (e["uses"] + 1) / max(1, e["bytes"])}[self.policy]
        while self.budget is not None and sum(e["bytes"] for e in self.manifest.values()) > self.budget:
            rest = [k for k, e in self.manifest.items() if not e["core"]]
            if not rest:
                break
            key = min(rest, key=lambda k: rank(self.manifest[k]))
            self._fs.delete(self._fs_path(f"{self.path}/{key}"), True)
            del self.manifest[key]
        self._save()

    def _read(self, key: str, buckets: list[int] | None = None) -> tuple[PatternTemplate, DataFrame]:
        e = self.manifest[key]
        e["last_used"], e["uses"] = time.time(), e["uses"] + 1
        df = self.spark.read.parquet(f"{self.path}/{key}")
        return PatternTemplate(tuple(e["variables"])), (df if buckets is None else df.where(F.col("bucket").isin(buckets))).drop("bucket")

    def touched(self, pieces: DataFrame) -> list[int]:
        """The buckets of the bigram index that hold given bigrams (two columns); their number is bounded by the index's."""
        n = self.manifest[CORE.canonical().key()]["buckets"]
        first, last = (pieces.columns * 2)[:2]
        return sorted(r.b for r in pieces.select(self._bucket([first, last], n).alias("b")).distinct().collect())

    def lists_of(self, piece: PatternTemplate, cells: DataFrame, n: int | None = None) -> DataFrame:
        """The postings of a bigram piece from the partitions that can hold the given bindings (all partitions if their number ``n`` is unknown)."""
        source, post = self._read(CORE.canonical().key(), self.touched(cells) if n is not None else None)
        return derive(named(post, source, CORE), CORE, piece).drop("u")

    def bytes_of(self, t: PatternTemplate, cells: DataFrame) -> int:
        """Bytes of the bigram lists' partitions that verifying the cells reads."""
        sizes = self.manifest[CORE.canonical().key()]["sizes"]
        return sum(sizes[str(b)] for piece in t.bigrams() for b in self.touched(cells.select(*piece.columns)))

    def fetch(self, t: PatternTemplate) -> DataFrame:
        """Postings of a template: stored, derived from a more general one, or joined from stored or rebuilt parts."""
        if t.domains or t.distinct_bindings:
            return within(self.fetch(PatternTemplate(t.variables)), t)
        key = t.canonical().key()
        if key in self.manifest:
            source, df = self._read(key)
            return named(df, source, t)
        for other in sorted(self.manifest, key=lambda k: self.manifest[k]["bytes"]):
            if t.derive_from(PatternTemplate(tuple(self.manifest[other]["variables"]))) is not None:
                source, df = self._read(other)
                return derive(df, source, t)
        if len(t) <= 2:
            raise KeyError(f"the bigram index is missing, {t} can't be built")
        left, right, shift = t.split()
        return join_lists(self.fetch(left), self.fetch(right), shift, [c for c in right.columns if c in left.columns]).select(*t.columns, "sid", "u", "positions")

    def rebuild(self, t: PatternTemplate) -> DataFrame:
        """From the bigram index alone, whatever else is stored."""
        source, core = self._read(CORE.canonical().key())
        return index_by_joins(named(core, source, CORE), t)
