"""Exact values of candidate cells, all in one job: by the bigram lists they need, or by one scan."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..template import PatternTemplate
from . import windows
from .cuboid import aggregate
from .postings import cuboid_from_postings, derive, join_lists

#: Candidate rows up to which the set is broadcast; larger sets are joined by shuffle.
BROADCAST_CELLS = 500_000
CORE = PatternTemplate(("X", "Y"))


def _semi(rows: DataFrame, cells: DataFrame, cols: list[str], n: int | None, how: str = "left_semi") -> DataFrame:
    held = cells.select(*cols).distinct()
    return rows.join(F.broadcast(held) if n is not None and n <= BROADCAST_CELLS else held, cols, how)


def _valued(rows: DataFrame, t: PatternTemplate, agg: str, least_count: int) -> DataFrame:
    """(bindings, value) of cells of at least ``least_count`` sequences."""
    cells = rows.groupBy(*t.columns).agg(aggregate(agg), F.count("*").alias("_n"))
    return (cells.where(F.col("_n") >= least_count) if least_count > 1 else cells).drop("_n")


def verify_by_scan(cands: DataFrame, seqs: DataFrame, t: PatternTemplate, agg: str = "count", n: int | None = None, least_count: int = 1, physical: str = "rows") -> DataFrame:
    """(bindings, value) of the candidates by one scan of the sequences; for many candidates. Batches are counted first and the cells picked from the counts."""
    if physical == "batches" and agg == "count" and least_count == 1:
        return _semi(windows.batch_cells(seqs, t, False), cands, t.columns, n).groupBy(*t.columns).agg(F.sum("k").alias("value"))
    rows = windows.pattern_rows(seqs, t, () if agg == "count" else ("measure",))
    return _valued(_semi(rows, cands, t.columns, n), t, agg, least_count)


def candidate_lists(cands: DataFrame, core: DataFrame, piece: PatternTemplate, n: int | None = None, core_template: PatternTemplate = CORE) -> DataFrame:
    """The postings of a piece, cut to the candidates' bindings of it."""
    return _semi(derive(core, core_template, piece), cands, piece.columns, n).drop("u")


def verify_by_lists(cands: DataFrame, core, t: PatternTemplate, n: int | None = None, core_template: PatternTemplate = CORE, agg: str = "count", measures: DataFrame | None = None) -> DataFrame:
    """The same from the bigram index: each piece's lists are cut to the candidates' bigrams before they are joined.

    ``core`` is a table of postings, or an index store, of which only the partitions
    that hold the candidates' bigrams are read. A packed index counts on its own.
    """
    if hasattr(core, "counts"):
        if agg != "count" or n is None:
            raise ValueError("a packed index counts a known number of candidates")
        return core.counts(cands, t, n)
    out, have = None, set()
    for piece, shift in t.bigram_plan():
        post = candidate_lists(cands, core, piece, n, core_template) if isinstance(core, DataFrame) else _semi(core.lists_of(piece, cands.select(*piece.columns), n), cands, piece.columns, n)
        out = post if out is None else join_lists(out, post, shift, [c for c in piece.columns if c in have])
        have |= set(piece.columns)
    return cuboid_from_postings(_semi(out, cands, t.columns, n), t, agg, measures)


def verify_except(decided: DataFrame, seqs: DataFrame, t: PatternTemplate, agg: str = "count", n: int | None = None, least_count: int = 1) -> DataFrame:
    """Exact values of every cell that is not decided, for thresholds at which unseen cells may be icebergs."""
    rows = windows.pattern_rows(seqs, t, () if agg == "count" else ("measure",))
    return _valued(_semi(rows, decided, t.columns, n, "left_anti"), t, agg, least_count)
