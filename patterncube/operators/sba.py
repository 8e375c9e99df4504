"""Icebergs from a synopsis: three tests per cell, and exact values for what they leave open."""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import columns, stats
from ..functions.udf import accept_pvalue, accuracy_prob, prune_pvalue
from ..query import Requirement
from ..sources.io import cut_lineage
from ..template import PatternTemplate
from . import verify
from .synopsis import SynopsisCache, cells_of_lists, draw_synopsis, synopsis_cells


def classify(cells: DataFrame, req: Requirement, x: float, estimator: str = "kmv", trials: str = "sigma", theta: float | None = None, cut: stats.Cutoffs | None = None) -> DataFrame:
    """Cells with estimate, upsilon and verdict: pruned, estimated, undecided or imprecise (``cut`` are cut-offs found before).

    Both tests are one integer comparison; only accepted cells reach the accuracy
    function. With x = 1 the sample is everything and each count exact.
    """
    cut = cut or family_cutoffs(None, req, x, trials=trials, theta=theta)
    k, u = F.col("k"), F.col("u_max")
    estimate = k.cast("double") if x >= 1 else columns.kmv(k, u) if estimator == "kmv" else columns.scaled(k, x)
    with_test = cells.withColumn("estimate", estimate).withColumn("test", columns.verdict(k, cut.prune, cut.accept))
    sure = F.lit(1.0) if x >= 1 else accuracy_prob(k.cast("double"), F.col("estimate"), F.lit(float(req.epsilon)))
    ups = F.when(F.col("test") == "accepted", sure)
    out = with_test.withColumn("upsilon", ups)
    named = F.when(F.col("test") != "accepted", F.col("test")).when(F.col("upsilon") >= req.alpha, "estimated").otherwise("imprecise")
    return out.withColumn("verdict", named).drop("test")


def with_pvalues(cells: DataFrame, req: Requirement, x: float) -> DataFrame:
    """The two p-value bounds of each cell, for reports."""
    s, r, k = F.lit(float(req.count_sigma)), F.lit(float(x)), F.col("k").cast("double")
    return cells.withColumn("p_prune", prune_pvalue(k, s, r)).withColumn("p_accept", accept_pvalue(k, s, r))


def bonferroni(theta: float, cells: int) -> float:
    """Significance of each of so many tests that keeps the family's (an extension)."""
    return 1 - (1 - theta) / max(1, cells)


def family_cutoffs(cells: DataFrame | None, req: Requirement, x: float, family: str = "cell", trials: str = "sigma", theta: float | None = None) -> stats.Cutoffs:
    """The cut-offs of both tests: per cell as described, or (extensions) for all seen cells together.

    ``bonferroni`` divides the error by the number of cells; ``fdr`` takes the
    step-up rule of false discovery rates over the cells' p-values. As these depend
    on the hits only, the rule needs no more than the cells counted by hits.
    """
    if x >= 1:
        return stats.Cutoffs(req.count_sigma - 1, req.count_sigma)
    theta = theta or req.theta
    if family == "cell":
        return stats.cutoffs(req.count_sigma, theta, x, trials)
    if family == "bonferroni":
        return stats.cutoffs(req.count_sigma, bonferroni(theta, cells.count()), x, trials)
    if family != "fdr":
        raise ValueError(f"unknown family {family}")
    hist = sorted((r.k, r.n) for r in cells.groupBy("k").agg(F.count("*").alias("n")).collect())
    return stats.fdr_cutoffs([k for k, _ in hist], [n for _, n in hist], req.count_sigma, theta, x, trials)


#: Cells left by the pruning test that become a local table. Their number has a bound that does not grow with the
#: data: each has more than k_prune hits, and all cells together at most (sample size * sequence length) hits.
DRIVER_CELLS = 50_000


def surviving(cells: DataFrame, t: PatternTemplate, req: Requirement, x: float, cut: stats.Cutoffs, estimator: str = "kmv") -> tuple[DataFrame, int, bool]:
    """(the cells that pruning leaves, with their verdicts; how many are open; whether they are a local table).

    Few cells are classified from one job's rows, more in a checkpointed table, by
    the same three tests.
    """
    left = cells.where(F.col("k") > cut.prune)
    rows = left.limit(DRIVER_CELLS + 1).collect()
    if len(rows) > DRIVER_CELLS:
        marked = cut_lineage(classify(left, req, x, estimator, cut=cut))
        return marked, marked.where("verdict <> 'estimated'").count(), False
    k, u = np.array([r["k"] for r in rows], dtype=float), np.array([r["u_max"] for r in rows], dtype=float)
    estimate = k if x >= 1 else stats.kmv_estimate(k, u) if estimator == "kmv" else k / x
    taken = k >= cut.accept
    ups = np.ones(len(rows))
    if x < 1 and taken.any():
        ups[taken] = stats.accuracy_prob(k[taken], estimate[taken], req.epsilon)
    out = [
        (*r, e, p if a else None, "undecided" if not a else "estimated" if p >= req.alpha else "imprecise")
        for r, e, p, a in zip(rows, estimate.tolist(), ups.tolist(), taken.tolist(), strict=True)
    ]
    schema = T.StructType([*left.schema.fields, *T.StructType.fromDDL("estimate double, upsilon double, verdict string").fields])
    return cells.sparkSession.createDataFrame(out, schema), sum(r[-1] != "estimated" for r in out), True


def iceberg_synopsis(
    seqs: DataFrame,
    t: PatternTemplate,
    req: Requirement,
    x: float,
    synopsis: DataFrame | None = None,
    core=None,
    verify_with: str | Callable[..., str] | None = None,
    family: str = "cell",
    estimator: str = "kmv",
    trials: str = "sigma",
    lists: SynopsisCache | None = None,
    physical: str = "rows",
) -> DataFrame:
    """(bindings, value, is_exact, verdict, k, u_max, upsilon) of the icebergs: estimates where all tests pass, exact values else.

    Hits come from the lists of the synopsis if a cache of them is given, or from one
    scan of the synopsis. Exact values come by joining the bigram lists of ``core`` (an
    index store, or a table of postings), by a scan where there is none or
    ``verify_with`` says scan (it may be a rule that is asked once the open cells are known). If even cells without a hit may be icebergs, every
    cell that is not decided is verified, by a scan.
    """
    if lists is not None:
        cells = cells_of_lists(lists.fetch(t), t)
    else:
        cells = synopsis_cells(draw_synopsis(seqs, x) if synopsis is None else synopsis, t, physical=physical)
    cut = family_cutoffs(cells, req, x, family, trials)
    marked, n, local = surviving(cells, t, req, x, cut, estimator)
    shown = [*t.columns, "verdict", "k", "u_max", "upsilon"]
    estimated = marked.where("verdict = 'estimated'").select(*t.columns, F.col("estimate").alias("value"), F.lit(x >= 1).alias("is_exact"), *shown[len(t.columns) :])
    if cut.zero_hit_safe or x >= 1:
        if n == 0:
            return estimated
        open_ = marked.where("verdict <> 'estimated'")
        how = verify_with(core, open_, t, n) if callable(verify_with) else verify_with
        if core is not None and how != "scan":
            exact = verify.verify_by_lists(open_, core, t, n)
        else:
            exact = verify.verify_by_scan(open_, seqs, t, n=n, physical=physical)
    else:
        decided = marked.where("verdict = 'estimated'")
        exact = verify.verify_except(decided, seqs, t, n=None if not local else decided.count())
    notes = marked.select(*shown)
    exact = exact.where(F.col("value") >= req.count_sigma).join(F.broadcast(notes) if local else notes, t.columns, "left")
    return estimated.unionByName(
        exact.select(*t.columns, F.col("value").cast("double").alias("value"), F.lit(True).alias("is_exact"), F.coalesce("verdict", F.lit("unseen")).alias("verdict"), F.coalesce("k", F.lit(0)).alias("k"), "u_max", "upsilon")
    )


def iceberg_progressive(seqs: DataFrame, t: PatternTemplate, req: Requirement, rates: tuple[float, ...], core=None) -> DataFrame:
    """Undecided cells are tried again on larger nested samples before the exact step (an extension; theta is split over the looks).

    Cells first seen in a later sample are tested there. If a cell without a hit in
    the last sample may be an iceberg, every cell that is not decided is verified.
    """
    theta = 1 - (1 - req.theta) / len(rates)
    step = Requirement(req.sigma, theta, req.epsilon, req.alpha)
    todo, done, decided = None, None, None
    for x in rates:
        cells = synopsis_cells(draw_synopsis(seqs, x), t)
        cells = cells if decided is None else cells.join(decided, t.columns, "left_anti")
        marked = cut_lineage(classify(cells, step, x))
        got = marked.where("verdict = 'estimated'").select(*t.columns, F.col("estimate").alias("value"), F.lit(x >= 1).alias("is_exact"))
        done = got if done is None else done.unionByName(got)
        sure = marked.where("verdict in ('estimated', 'pruned')").select(*t.columns)
        decided = sure if decided is None else decided.unionByName(sure)
        todo = marked.where("verdict in ('undecided', 'imprecise')").select(*t.columns)
    if x >= 1 or stats.cutoffs(step.count_sigma, theta, x).zero_hit_safe:
        n = todo.count()
        exact = verify.verify_by_lists(todo, core, t, n) if core is not None else verify.verify_by_scan(todo, seqs, t, n=n)
    else:
        exact = verify.verify_except(decided, seqs, t, n=decided.count())
    exact = exact.where(F.col("value") >= req.count_sigma)
    return done.unionByName(exact.select(*t.columns, F.col("value").cast("double").alias("value"), F.lit(True).alias("is_exact")))


def measure_cells(synopsis: DataFrame, t: PatternTemplate, x: float) -> DataFrame:
    """(bindings, k, sum_est, sum_se, avg_est, avg_se): SUM and AVG estimates with standard errors (our formulas)."""
    from . import windows

    m = F.col("measure").cast("double")
    g = windows.pattern_rows(synopsis, t, ("measure",)).groupBy(*t.columns).agg(F.count("*").alias("k"), F.sum(m).alias("s"), F.sum(m * m).alias("q"))
    spread = F.sqrt(F.greatest(F.lit(0.0), F.col("q") - F.col("s") * F.col("s") / F.col("k")) / F.greatest(F.lit(1), F.col("k") - 1))
    return g.select(
        *t.columns,
        "k",
        (F.col("s") / x).alias("sum_est"),
        (F.sqrt(F.col("q") * (1 - x)) / x).alias("sum_se"),
        (F.col("s") / F.col("k")).alias("avg_est"),
        (spread * F.sqrt(F.lit(1 - x) / F.col("k"))).alias("avg_se"),
    )


#: Hits below which a sampled SUM or AVG is not trusted: its spread is unknown (one hit has none), its interval not normal.
LEAST_HITS = 30


def classify_measure(cells: DataFrame, req: Requirement, agg: str, x: float, rare: stats.Cutoffs | None = None) -> DataFrame:
    """The three tests on normal intervals of a SUM or AVG estimate (an extension); cells of few hits stay undecided unless the sample is everything.

    ``rare`` are the cut-offs of the number of sequences that a cell must have: cells
    up to the first are pruned, cells below the second are not estimated.
    """
    z, za = stats.normal_quantile(req.theta), stats.normal_quantile((1 + req.alpha) / 2)
    est, se, k = F.col(f"{agg}_est"), F.col(f"{agg}_se"), F.col("k")
    least = LEAST_HITS if rare is None else max(LEAST_HITS, rare.accept)
    few = F.lit(False) if x >= 1 else k < least
    name = F.when(few, "undecided").when(est + z * se < req.sigma, "pruned").when(est - z * se < req.sigma, "undecided").when(za * se <= req.epsilon * est, "estimated").otherwise("imprecise")
    if rare is not None and x < 1:
        name = F.when(k <= rare.prune, "pruned").otherwise(name)
    return cells.withColumn("estimate", est).withColumn("verdict", name)


def iceberg_measure(seqs: DataFrame, t: PatternTemplate, req: Requirement, x: float, agg: str, least_count: int = 1, largest: float | None = None) -> DataFrame:
    """SUM or AVG icebergs from a synopsis, exact values for all cells that it does not decide (an extension).

    ``least_count`` asks for cells of at least so many sequences. ``largest`` bounds
    the measure of a sequence (it must be true, and measures not negative): a cell of
    SUM >= sigma then has at least sigma / largest sequences. If one of the two makes
    a cell without a hit safe to prune, only open cells are verified; else one
    sequence may make an iceberg, and all cells that are not decided are verified.
    """
    if agg not in ("sum", "avg"):
        raise ValueError("sampled measures are sum and avg")
    need = max(least_count, math.ceil(req.sigma / largest) if agg == "sum" and largest else 1)
    rare = stats.cutoffs(need, req.theta, x) if x < 1 and need > 1 else None
    if rare is not None and least_count <= 1:
        rare = stats.Cutoffs(rare.prune, 0)  # the number of sequences is no condition of its own
    marked = cut_lineage(classify_measure(measure_cells(draw_synopsis(seqs, x), t, x), req, agg, x, rare))
    if x >= 1:
        marked = marked.where(F.col("k") >= least_count)
    estimated = marked.where("verdict = 'estimated'").select(*t.columns, F.col("estimate").alias("value"), F.lit(x >= 1).alias("is_exact"))
    if x >= 1 or (rare is not None and rare.zero_hit_safe):
        open_ = marked.where("verdict in ('undecided', 'imprecise')")
        exact = verify.verify_by_scan(open_, seqs, t, agg, n=open_.count(), least_count=least_count)
    else:
        decided = marked.where("verdict in ('estimated', 'pruned')")
        exact = verify.verify_except(decided, seqs, t, agg, n=decided.count(), least_count=least_count)
    exact = exact.where(F.col("value") >= req.sigma)
    return estimated.unionByName(exact.select(*t.columns, F.col("value").cast("double").alias("value"), F.lit(True).alias("is_exact")))
