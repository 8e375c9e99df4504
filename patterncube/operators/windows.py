"""Occurrences of a template in sequences."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

from ..functions import matching
from ..template import PatternTemplate, column_of


def occurrences(syms: Column, t: PatternTemplate) -> Column:
    """array<struct(bindings..., pos)>: contiguous matches, 1-based start positions. Inside one row, no shuffle."""
    m = len(t)
    room = F.size(syms) - m
    starts = F.when(room >= 0, F.sequence(F.lit(0), room)).otherwise(F.expr("cast(array() as array<int>)"))
    at = lambda i: lambda k: F.get(syms, i + k)
    hits = F.filter(starts, lambda i: t.predicate(at(i)))
    return F.transform(hits, lambda i: F.struct(*[F.get(syms, i + t.first(v)).alias(column_of(v)) for v in t.distinct], (i + 1).alias("pos")))


def patterns(syms: Column, t: PatternTemplate) -> Column:
    """array<struct(bindings...)>: the different patterns of one sequence."""
    return F.array_distinct(F.transform(occurrences(syms, t), lambda o: F.struct(*[o[c].alias(c) for c in t.columns])))


def pattern_rows(seqs: DataFrame, t: PatternTemplate, keep: tuple[str, ...] = ("sid", "u", "measure"), chunked: bool = False) -> DataFrame:
    """One row per (sequence, pattern) from array form. ``chunked`` sequences are made distinct by sid (one more shuffle)."""
    rows = seqs.select(*[c for c in keep if c in seqs.columns], F.explode(patterns(F.col("syms"), t)).alias("p")).select(*[c for c in keep if c in seqs.columns], "p.*")
    return rows.dropDuplicates(["sid", *t.columns]) if chunked else rows


def batch_cells(seqs: DataFrame, t: PatternTemplate, with_u: bool) -> DataFrame:
    """(bindings, k[, u_max]): cells counted within Arrow batches, to be added up by pattern."""
    kind = seqs.schema["syms"].dataType.elementType
    out = [T.StructField(c, kind) for c in t.columns] + [T.StructField("k", T.LongType())] + ([T.StructField("u_max", T.DoubleType())] if with_u else [])
    return seqs.select(*(["u"] if with_u else []), "syms").mapInArrow(matching.partial_cells(t, to_arrow_type(kind), with_u), T.StructType(out))


def occurrence_rows(seqs: DataFrame, t: PatternTemplate, keep: tuple[str, ...] = ("sid", "u")) -> DataFrame:
    """One row per (sequence, pattern, position)."""
    return seqs.select(*[c for c in keep if c in seqs.columns], F.explode(occurrences(F.col("syms"), t)).alias("p")).select(*[c for c in keep if c in seqs.columns], "p.*")


def pattern_rows_from_rows(rows: DataFrame, t: PatternTemplate) -> DataFrame:
    """The same from row form: symbols of the next positions come from a window over sid; nulls break nothing but match nothing."""
    w = Window.partitionBy("sid").orderBy("pos")
    cols = [F.col("sym") if i == 0 else F.lead("sym", i).over(w) for i in range(len(t))]
    wide = rows.select("sid", "pos", "measure", *[c.alias(f"_{i}") for i, c in enumerate(cols)])
    hits = wide.where(t.predicate(lambda i: F.col(f"_{i}"))).where(F.col(f"_{len(t) - 1}").isNotNull())
    return hits.select("sid", "measure", *[F.col(f"_{t.first(v)}").alias(column_of(v)) for v in t.distinct]).dropDuplicates(["sid", *t.columns])


def match_by_self_join(rows: DataFrame, t: PatternTemplate) -> DataFrame:
    """(sid, bindings): the naive matcher, m - 1 self joins on (sid, position); an independent check of the others."""
    out = rows.select("sid", "pos", F.col("sym").alias("_0"))
    for i in range(1, len(t)):
        nxt = rows.select("sid", (F.col("pos") - i).alias("pos"), F.col("sym").alias(f"_{i}"))
        out = out.join(nxt, ["sid", "pos"])
    hits = out.where(t.predicate(lambda i: F.col(f"_{i}")))
    return hits.select("sid", *[F.col(f"_{t.first(v)}").alias(column_of(v)) for v in t.distinct]).distinct()
