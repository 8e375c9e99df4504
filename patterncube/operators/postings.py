"""Posting lists with start positions: building, joining, deriving, aggregating.

A postings table holds (bindings, sid, u, positions): 1-based, sorted starts.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..template import PatternTemplate, column_of
from . import windows


def postings_by_scan(seqs: DataFrame, t: PatternTemplate) -> DataFrame:
    """The index of a template by one scan; groups are one pattern of one sequence, so no group grows with the data."""
    keys = [*t.columns, "sid"] + (["u"] if "u" in seqs.columns else [])
    return windows.occurrence_rows(seqs, t).groupBy(*keys).agg(F.array_sort(F.collect_list("pos")).alias("positions"))


def join_lists(left: DataFrame, right: DataFrame, shift: int, on: list[str]) -> DataFrame:
    """Postings of the joined pattern: same sequence, a start i on the left and i + shift on the right.

    ``on`` are the shared variables' columns. Joined on sid and bindings, positions
    are intersected inside the row; nothing is exploded.
    """
    keys = ["sid", *on]
    r = right.select(*keys, *[c for c in right.columns if c not in {*keys, "u", "positions"}], F.col("positions").alias("_r"))
    both = left.join(r, keys)
    hits = F.array_intersect("positions", F.transform("_r", lambda p: p - shift))
    return both.withColumn("positions", hits).where(F.size("positions") > 0).drop("_r")


def intersect_ids(left: DataFrame, right: DataFrame, on: list[str]) -> DataFrame:
    """Left postings whose sequence also has the right pattern, anywhere: an upper bound of the join, positions aside."""
    return left.join(right.select("sid", *on).distinct(), ["sid", *on], "left_semi")


def named(postings: DataFrame, source: PatternTemplate, target: PatternTemplate) -> DataFrame:
    """Postings with the columns of an equally shaped template."""
    return postings.select(*[F.col(a).alias(b) for a, b in zip(source.columns, target.columns, strict=True)], *[c for c in ("sid", "u", "positions") if c in postings.columns])


def derive(postings: DataFrame, source: PatternTemplate, target: PatternTemplate) -> DataFrame | None:
    """The index of a template from that of a more general one, by a filter; None where it can't be."""
    equal = target.derive_from(source)
    if equal is None:
        return None
    for a, b in equal:
        postings = postings.where(F.col(a) == F.col(b))
    first = {}
    for v, w in zip(source.variables, target.variables, strict=True):
        first.setdefault(w, column_of(v))
    return postings.select(*[F.col(first[w]).alias(column_of(w)) for w in target.distinct], *[c for c in ("sid", "u", "positions") if c in postings.columns])


def restricted(postings: DataFrame, x: float) -> DataFrame:
    """The lists of the synopsis: postings whose sequence is sampled at rate x."""
    return postings.where(F.col("u") <= x)


def cuboid_from_postings(postings: DataFrame, t: PatternTemplate, agg: str = "count", measures: DataFrame | None = None) -> DataFrame:
    """(bindings, value): list sizes, occurrences, or an aggregate of the sequences' measures."""
    if agg == "count":
        return postings.groupBy(*t.columns).agg(F.count("*").alias("value"))
    if agg == "occurrences":
        return postings.groupBy(*t.columns).agg(F.sum(F.size("positions")).alias("value"))
    from .cuboid import aggregate

    return postings.join(measures.select("sid", "measure"), "sid").groupBy(*t.columns).agg(aggregate(agg))


def index_by_joins(core: DataFrame, t: PatternTemplate, core_template: PatternTemplate = PatternTemplate(("X", "Y"))) -> DataFrame:
    """The index of a template from the bigram index, by m - 2 joins from left to right."""
    pieces = [(derive(core, core_template, piece), piece, shift) for piece, shift in t.bigram_plan()]
    out, have = pieces[0][0], set(pieces[0][1].columns)
    for post, piece, shift in pieces[1:]:
        out = join_lists(out, post, shift, [c for c in piece.columns if c in have])
        have |= set(piece.columns)
    return within(out, t).select(*t.columns, *[c for c in ("sid", "u", "positions") if c in out.columns])


def within(postings: DataFrame, t: PatternTemplate) -> DataFrame:
    """Postings of a template's variables cut to its domains and, if it asks for them, to distinct bindings."""
    for v, values in t.domains:
        postings = postings.where(F.col(column_of(v)).isin(*values))
    if t.distinct_bindings:
        for i, a in enumerate(t.columns):
            for b in t.columns[:i]:
                postings = postings.where(F.col(a) != F.col(b))
    return postings


def inverted_cuboid(core: DataFrame, t: PatternTemplate, agg: str = "count", measures: DataFrame | None = None) -> DataFrame:
    """The full cuboid by the inverted-list method."""
    return cuboid_from_postings(index_by_joins(core, t), t, agg, measures)
