"""Cost and accuracy measures of answers."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..template import PatternTemplate


def relative_error(result: DataFrame, truth: DataFrame, t: PatternTemplate) -> DataFrame:
    """(bindings, value, truth, rel_error) of estimated cells."""
    true = truth.withColumnRenamed("value", "truth")
    return result.where(~F.col("is_exact")).join(true, t.columns).withColumn("rel_error", F.abs(F.col("value") - F.col("truth")) / F.col("truth"))


def coverage(result: DataFrame, truth: DataFrame, t: PatternTemplate, eps: float) -> DataFrame:
    """One row: estimated cells, and how many lie within eps."""
    err = relative_error(result, truth, t)
    return err.agg(F.count("*").alias("estimated"), F.coalesce(F.sum((F.col("rel_error") <= eps).cast("long")), F.lit(0)).alias("within"))


def confusion(marked: DataFrame, truth: DataFrame, t: PatternTemplate, sigma: float) -> DataFrame:
    """One row: icebergs, those pruned or unseen (lost), and accepted cells that are none."""
    both = truth.join(marked.select(*t.columns, "verdict"), t.columns, "left")
    ice = F.col("value") >= sigma
    lost = ice & F.coalesce(F.col("verdict") == "pruned", F.lit(True))
    false = ~ice & F.col("verdict").isin("estimated", "imprecise")
    count = lambda c: F.coalesce(F.sum(c.cast("long")), F.lit(0))
    return both.agg(count(ice).alias("icebergs"), count(lost).alias("lost"), count(F.coalesce(false, F.lit(False))).alias("false_accepts"))


def verdict_counts(marked: DataFrame) -> DataFrame:
    return marked.groupBy("verdict").agg(F.count("*").alias("cells"))


def timed(run: Callable[[], DataFrame]) -> tuple[float, int]:
    """(seconds, rows) of computing an answer in full."""
    start = time.perf_counter()
    rows = run().count()
    return time.perf_counter() - start, rows


def bytes_read(df: DataFrame) -> int:
    """Bytes of the files that a plan reads."""
    spark = df.sparkSession
    conf = spark._jsc.hadoopConfiguration()
    total = 0
    for f in df.inputFiles():
        p = spark._jvm.org.apache.hadoop.fs.Path(f)
        total += p.getFileSystem(conf).getFileStatus(p).getLen()
    return total


def scanned(df: DataFrame) -> dict[str, int]:
    """Run a plan in full and add up what its file scans say they read: files, bytes and rows (after partition pruning)."""
    execution = df._jdf.queryExecution()
    execution.toRdd().count()
    out = {"files": 0, "bytes": 0, "rows": 0}

    def visit(node) -> None:
        name = node.getClass().getSimpleName()
        if name == "AdaptiveSparkPlanExec":
            return visit(node.executedPlan())
        if name.endswith("QueryStageExec"):
            return visit(node.plan())
        if name == "ReusedExchangeExec":
            return None
        held = node.metrics()
        if name == "FileSourceScanExec":
            for key, metric in (("files", "numFiles"), ("bytes", "filesSize"), ("rows", "numOutputRows")):
                if held.contains(metric):
                    out[key] += held.apply(metric).value()
        children = node.children()
        for k in range(children.size()):
            visit(children.apply(k))
        return None

    visit(execution.executedPlan())
    return out
