"""Full cuboids by one counting scan or by lists, exact icebergs, marginals and display forms."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..template import PatternTemplate, column_of
from . import windows


def aggregate(agg: str) -> Column:
    """Aggregate of the sequences of a cell, named value."""
    m = F.col("measure")
    return {"count": F.count("*"), "sum": F.sum(m), "avg": F.avg(m), "min": F.min(m), "max": F.max(m), "stddev": F.stddev_samp(m)}[agg].alias("value")


def counter_cuboid(seqs: DataFrame, t: PatternTemplate, agg: str = "count", chunked: bool = False, physical: str = "rows") -> DataFrame:
    """(bindings, value) of every non-empty cell, by one scan: patterns are made distinct inside a row, one shuffle by pattern.

    ``physical="batches"`` counts whole Arrow batches at once (counts of whole sequences only).
    """
    if physical == "batches":
        if agg != "count" or chunked:
            raise ValueError("batches are counted for whole sequences only")
        return windows.batch_cells(seqs, t, False).groupBy(*t.columns).agg(F.sum("k").alias("value"))
    keep = ("sid",) if agg == "count" and chunked else () if agg == "count" else ("sid", "measure") if chunked else ("measure",)
    return windows.pattern_rows(seqs, t, keep, chunked).groupBy(*t.columns).agg(aggregate(agg))


def counter_cuboid_rows(rows: DataFrame, t: PatternTemplate, agg: str = "count") -> DataFrame:
    """The same from row form (one shuffle by sid more)."""
    return windows.pattern_rows_from_rows(rows, t).groupBy(*t.columns).agg(aggregate(agg))


def occurrence_cuboid(seqs: DataFrame, t: PatternTemplate) -> DataFrame:
    """Occurrences instead of sequences per cell (an extension)."""
    return windows.occurrence_rows(seqs, t, ()).groupBy(*t.columns).agg(F.count("*").alias("value"))


def frequent_bigrams(seqs: DataFrame, t: PatternTemplate, sigma: float, agg: str = "count") -> list[tuple[tuple[str, str], DataFrame]]:
    """For each different bigram piece of a template: its variables and the bindings that reach sigma."""
    out = {}
    for piece in t.bigrams():
        if piece.variables not in out:
            out[piece.variables] = counter_cuboid(seqs, piece, agg).where(F.col("value") >= sigma).drop("value")
    return list(out.items())


def iceberg_exact(seqs: DataFrame, t: PatternTemplate, sigma: float, agg: str = "count", subpattern_bound: bool = False, physical: str = "rows") -> DataFrame:
    """(bindings, value) of the cells of at least sigma.

    ``subpattern_bound`` first drops windows that hold an infrequent bigram; sound for
    counts and for sums of non-negative measures, since a pattern's sequences hold all
    its pieces.
    """
    if not subpattern_bound:
        return counter_cuboid(seqs, t, agg, physical=physical).where(F.col("value") >= sigma)
    if agg not in ("count", "sum"):
        raise ValueError("the bound holds for counts and non-negative sums only")
    rows = windows.pattern_rows(seqs, t, ("measure",))
    for variables, cells in frequent_bigrams(seqs, t, sigma, agg):
        cols = list(dict.fromkeys(column_of(v) for v in variables))
        rows = rows.join(cells.select(*cols), cols, "left_semi")
    return rows.groupBy(*t.columns).agg(aggregate(agg)).where(F.col("value") >= sigma)


def iceberg_many(seqs: DataFrame, templates: Sequence[PatternTemplate], sigma: float) -> DataFrame:
    """Counts of several templates from one scan: (template, pattern, value), patterns as comma-joined symbols."""
    parts = [_labelled(t) for t in templates]
    rows = seqs.select(F.explode(F.concat(*parts)).alias("r")).select("r.*")
    return rows.groupBy("template", "pattern").agg(F.count("*").alias("value")).where(F.col("value") >= sigma)


def _labelled(t: PatternTemplate) -> Column:
    def one(p: Column) -> Column:
        return F.struct(F.lit(str(t)).alias("template"), F.concat_ws(",", *[p[column_of(v)].cast("string") for v in t.variables]).alias("pattern"))

    return F.transform(windows.patterns(F.col("syms"), t), one)


def marginal(seqs: DataFrame, t: PatternTemplate, keep: Sequence[str]) -> DataFrame:
    """Cells over some variables only, recounted: a sequence lies in many cells, so sums of counts would be wrong."""
    cols = [column_of(v) for v in keep]
    return windows.pattern_rows(seqs, t, ("sid",)).select("sid", *cols).distinct().groupBy(*cols).agg(F.count("*").alias("value"))


def dense_grid(cuboid: DataFrame, domain: DataFrame, t: PatternTemplate, limit: int = 10_000) -> DataFrame:
    """All cells over a small domain, empty ones as 0; refused beyond ``limit`` cells."""
    if t.cell_bound(domain.count()) > limit:
        raise ValueError("too many cells to show")
    grid = None
    for c in t.columns:
        part = domain.select(F.col(domain.columns[0]).alias(c))
        grid = part if grid is None else grid.crossJoin(part)
    return grid.join(cuboid, t.columns, "left").withColumn("value", F.coalesce("value", F.lit(0)))


def pivoted(cuboid: DataFrame, row: str, column: str, values: Sequence) -> DataFrame:
    """A two-dimensional view with one column per value."""
    return cuboid.groupBy(row).pivot(column, list(values)).agg(F.first("value"))


def top_cells(cuboid: DataFrame, k: int, columns: Sequence[str]) -> DataFrame:
    """The k largest cells; ties by bindings."""
    return cuboid.orderBy(F.desc("value"), *columns).limit(k)
