"""SQL surface: registered functions and views, and iceberg queries over a view."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .functions import udf
from .operators.cuboid import counter_cuboid
from .operators.postings import postings_by_scan
from .plans.planner import answer
from .plans.store import IndexStore
from .query import IcebergQuery, Requirement
from .template import PatternTemplate


def register(spark: SparkSession) -> None:
    """Functions for SQL text."""
    udf.register(spark)


def views(spark: SparkSession, seqs: DataFrame, name: str = "sequences", template: str | None = None) -> None:
    """The sequences, their bigram postings and, for a template, its cells as temporary views."""
    seqs.createOrReplaceTempView(name)
    postings_by_scan(seqs, PatternTemplate(("X", "Y"))).createOrReplaceTempView(f"{name}_postings_xy")
    if template:
        counter_cuboid(seqs, PatternTemplate.of(template)).createOrReplaceTempView(f"{name}_cells")


def iceberg(
    spark: SparkSession,
    view: str,
    template: str,
    sigma: float,
    agg: str = "count",
    strategy: str = "scan",
    x: float | str = "required",
    theta: float = 0.95,
    epsilon: float = 0.1,
    alpha: float = 0.95,
    store: IndexStore | None = None,
) -> DataFrame:
    """An iceberg query over a view of sequences in array form; a strategy that can't compute the aggregate is refused."""
    q = IcebergQuery(PatternTemplate.of(template), Requirement(sigma, theta, epsilon, alpha), agg, strategy)
    return answer(spark.table(view), q, x, store)
