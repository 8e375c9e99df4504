"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

First the published experiment on generated data of $BENCH_SEQUENCES sequences (mean
length 300, 100 symbols, skew 0.5), read from Parquet each time: a store that holds
only the bigram index, no cached list, a synopsis of 100,000 sequences as a partition
prefix. The counting scan of the same data stands beside it, in the same physical
form (rows: expressions in the JVM; batches: Arrow). Then the letters of the documents
and the list method on the given tables. All answers are computed in full.
"""

from __future__ import annotations

import json
import os
import shutil
import sys
import tempfile
import time

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
os.environ["PYTHONPATH"] = os.pathsep.join([HERE, *filter(None, [os.environ.get("PYTHONPATH")])])

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from patterncube.operators import cuboid, postings, sba, synopsis
from patterncube.plans.packed import PackedIndex
from patterncube.plans.planner import few_cells
from patterncube.query import Requirement
from patterncube.sources.synth import generate_returns
from patterncube.template import PatternTemplate
from patterncube.workloads.sets import SETS

P = PatternTemplate.of
SYNOPSIS = 100_000  # sequences


class Bench:
    def __init__(self, spark: SparkSession, folder: str, sf_dir: str, cpus: int):
        self.spark, self.folder, self.sf_dir, self.cpus = spark, folder, sf_dir, cpus
        self.seconds: dict[str, float] = {}
        self.open: dict[str, int] = {}

    def timed(self, name: str, run) -> None:
        start = time.perf_counter()
        rows = run().collect()
        self.seconds[name] = round(time.perf_counter() - start, 3)
        if rows and "is_exact" in rows[0].__fields__:
            self.open[name] = sum(r.is_exact for r in rows)

    def step(self, name: str, run):
        start = time.perf_counter()
        out = run()
        self.seconds[name] = round(time.perf_counter() - start, 3)
        return out

    def published(self, n: int) -> None:
        """Counting scan against the sampled method over thresholds and synopsis sizes."""
        path = self.step("prepare_sequences", lambda: synopsis.write_sequences(generate_returns(self.spark, n, partitions=4 * self.cpus), f"{self.folder}/sequences"))
        seqs = synopsis.read_synopsis(self.spark, path)
        core = self.step("prepare_index", lambda: PackedIndex.build(seqs, f"{self.folder}/index"))

        def sampled(t: str, xi: float, size: int, physical: str):
            x = min(1.0, size / n)
            part = synopsis.read_synopsis(self.spark, path, x, seqs.schema)
            return sba.iceberg_synopsis(seqs, P(t), Requirement.from_selectivity(xi, n), x, part, core, few_cells(), physical=physical)

        sampled("XYYX", 0.05, SYNOPSIS, "batches").collect()  # compiled and warm
        for t, xis in (("XYYX", (0.005, 0.01, 0.02, 0.05, 0.1)), ("XYZX", (0.01, 0.02, 0.05, 0.1, 0.2))):
            for physical, some in (("rows", xis[::4]), ("batches", xis)):
                self.timed(f"cb_{t.lower()}_{physical}", lambda t=t, p=physical: cuboid.iceberg_exact(seqs, P(t), Requirement.from_selectivity(xis[0], n).count_sigma, physical=p))
                for xi in some:
                    self.timed(f"sba_{t.lower()}_{physical}_xi{xi}", lambda t=t, xi=xi, p=physical: sampled(t, xi, SYNOPSIS, p))
        for size in (1_000, 5_000, 10_000, 50_000, 200_000, 400_000):
            self.timed(f"sba_xyyx_batches_synopsis{size}", lambda size=size: sampled("XYYX", 0.005, size, "batches"))
        cache = synopsis.SynopsisCache(synopsis.read_synopsis(self.spark, path, SYNOPSIS / n))
        for name in ("cold", "warm"):
            self.timed(f"sba_xyyx_lists_{name}", lambda: sba.iceberg_synopsis(seqs, P("XYYX"), Requirement.from_selectivity(0.02, n), SYNOPSIS / n, core=core, lists=cache))
        cache.close()

    def given(self) -> None:
        """Letters of the documents, and the list method on orders."""
        letters = SETS["letters"](self.spark, self.sf_dir).repartition(self.cpus).persist()
        n = self.step("prepare_letters", lambda: letters.where(F.size("syms") > 0).count())
        for t in ("XYYX", "XYZX"):
            self.timed(f"cb_{t.lower()}_letters", lambda t=t: cuboid.iceberg_exact(letters, P(t), Requirement.from_selectivity(0.05, n).count_sigma))
            for xi in (0.05, 0.1, 0.2):
                self.timed(f"sba_{t.lower()}_letters_xi{xi}", lambda t=t, xi=xi: sba.iceberg_synopsis(letters, P(t), Requirement.from_selectivity(xi, n), 0.1))
        letters.unpersist()
        lists = postings.postings_by_scan(SETS["order_flags"](self.spark, self.sf_dir), P("XY")).persist()
        self.step("prepare_lists", lists.count)
        self.timed("ii_xyyx_order_flags", lambda: postings.inverted_cuboid(lists, P("XYYX")))
        lists.unpersist()


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), int(os.environ.get("BENCH_CPUS", "8"))
    n = int(os.environ.get("BENCH_SEQUENCES", "1000000"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", str(cpus))
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    folder = tempfile.mkdtemp(prefix="bench-")
    bench = Bench(spark, folder, sf_dir, cpus)
    try:
        bench.published(n)
        bench.given()
    finally:
        spark.stop()
        shutil.rmtree(folder, ignore_errors=True)
    total = sum(v for k, v in bench.seconds.items() if not k.startswith("prepare"))
    ratios = {}
    for k, v in bench.seconds.items():
        parts = k.split("_")
        if parts[0] == "sba" and (base := bench.seconds.get("_".join(["cb", *parts[1:3]]))):
            ratios[k] = round(base / v, 2)
    print(json.dumps({"metric": "headline queries", "value": round(total, 3), "unit": "sec", "queries": bench.seconds, "sf": os.path.basename(sf_dir.rstrip("/")).removeprefix("sf"), "sequences": n, "scan_over_sampled": ratios, "cells_verified": bench.open}))


if __name__ == "__main__":
    main()
