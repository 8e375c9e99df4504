"""Moving between cuboids: longer and shorter templates, slices, symbol hierarchies."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..template import PatternTemplate, column_of
from .cuboid import counter_cuboid
from .windows import pattern_rows


def slice_(seqs: DataFrame, t: PatternTemplate, variable: str, value: object) -> DataFrame:
    """The cuboid at one value of a variable."""
    return counter_cuboid(seqs, t.restrict(**{variable: [value]}))


def dice(seqs: DataFrame, t: PatternTemplate, domains: dict[str, Sequence]) -> DataFrame:
    """The cuboid over some values of some variables."""
    return counter_cuboid(seqs, t.restrict(**domains))


#: Symbols of a hierarchy up to which it is sent along as one map; larger ones are joined.
MAPPED_SYMBOLS = 100_000


def coarsen(seqs: DataFrame, levels: DataFrame) -> DataFrame:
    """Sequences with symbols replaced by their parents, (sym, parent) of a hierarchy; cuboids are recomputed, not summed.

    A symbol without a parent becomes null. A repeated symbol takes its least parent.
    """
    one = levels.where("sym is not null").groupBy("sym").agg(F.min("parent").alias("parent"))
    if one.limit(MAPPED_SYMBOLS + 1).count() <= MAPPED_SYMBOLS:
        lookup = one.agg(F.map_from_entries(F.collect_list(F.struct("sym", "parent"))).alias("_up"))
        return seqs.crossJoin(F.broadcast(lookup)).withColumn("syms", F.transform("syms", lambda s: F.element_at(F.col("_up"), s))).drop("_up")
    keep = [c for c in seqs.columns if c != "syms"]
    placed = seqs.select(*keep, F.posexplode_outer("syms").alias("_p", "sym")).join(one, "sym", "left")
    line = F.array_sort(F.collect_list(F.when(F.col("_p").isNotNull(), F.struct("_p", F.struct("parent").alias("_s")))))
    return placed.groupBy(*keep).agg(line.alias("_l")).select(*keep, F.transform("_l", lambda e: e["_s"]["parent"]).alias("syms"))


def refine(seqs: DataFrame, t: PatternTemplate, levels: DataFrame, parents: dict[str, Sequence]) -> DataFrame:
    """From a cell of a coarse cuboid down to its symbols: the cuboid of the bindings whose variables lie under the given parents."""
    rows = pattern_rows(seqs, t, ())
    for v, chosen in parents.items():
        under = levels.where(F.col("parent").isin(*chosen)).select(F.col("sym").alias(column_of(v))).distinct()
        rows = rows.join(under, column_of(v), "left_semi")
    return rows.groupBy(*t.columns).agg(F.count("*").alias("value"))


def navigate(seqs: DataFrame, t: PatternTemplate, move: str, variable: str | None = None) -> tuple[PatternTemplate, DataFrame]:
    """extend_right, extend_left, drop_last or drop_first: the new template and its cuboid."""
    new = getattr(t, move)(variable) if variable else getattr(t, move)()
    return new, counter_cuboid(seqs, new)
