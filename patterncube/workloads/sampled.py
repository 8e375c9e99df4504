"""Queries of the sampled method around stores, caches, the planner and symbol types, each with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import udf
from ..operators import cuboid as cb
from ..operators import navigate, postings, sba, synopsis, verify, windows
from ..plans import metrics, planner
from ..plans.packed import PackedIndex
from ..plans.store import IndexStore
from ..query import IcebergQuery, Requirement
from ..sources.io import shared
from ..template import PatternTemplate
from . import oracles as o
from .sets import SETS

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
P = PatternTemplate.of
#: Set, template, rate, selectivity and tolerance of the letters at which all verdicts occur.
LETTERS = ("letters", "XYYX", 0.5, 0.05, 0.2)


def query(name: str, sql: str) -> Callable[[Query], Query]:
    """Register a query with its SQL."""

    def keep(f: Query) -> Query:
        QUERIES[name], ORACLES[name] = f, sql
        return f

    return keep


def requirement(seqs: DataFrame, xi: float, eps: float) -> Requirement:
    return Requirement.from_selectivity(xi, seqs.where(F.size("syms") > 0).count(), epsilon=eps)


def shown(answer: DataFrame, t: PatternTemplate) -> DataFrame:
    return answer.select(*t.columns, F.round("value", 6).alias("value"), "is_exact", "verdict", "k")


def shown_sql(set_: str, t: str, x: float, xi: float, eps: float, more: str = "") -> str:
    return f"WITH {o.result(set_, t, x, xi, eps)} SELECT {', '.join(o.cols(t))}, round(value, 6) AS value, is_exact, verdict, k{more} FROM res"


# Symbols of every type: boolean, floating point, integer, and with nulls; exact values by scan and by posting lists
for _set, _t, _x, _xi in (("user_large", "XYYX", 0.5, 0.3), ("supp_discounts", "XYYX", 0.5, 0.05), ("user_keys", "XY", 0.5, 0.02), ("user_gaps", "XYYX", 0.5, 0.05)):
    for _how in ("scan", "lists"):

        def _typed(s: SparkSession, d: str, a=(_set, _t, _x, _xi, _how)) -> DataFrame:
            set_, t, x, xi, how = a
            seqs = SETS[set_](s, d)
            core = postings.postings_by_scan(seqs, P("XY")) if how == "lists" else None
            return shown(sba.iceberg_synopsis(seqs, P(t), requirement(seqs, xi, 0.2), x, core=core), P(t))

        query(f"sba_result_{_t.lower()}_{_set}{'_lists' if _how == 'lists' else ''}", shown_sql(_set, _t, _x, _xi, 0.2))(_typed)


@query("sba_store_xyyx_letters", shown_sql(*LETTERS))
def cold_store(s: SparkSession, d: str) -> DataFrame:
    """Bare stores: sequences and only the core index on disk, no list cached; the sample is a partition prefix, lists are read by partition."""
    _, t, x, xi, eps = LETTERS
    path = synopsis.write_sequences(SETS["letters"](s, d), shared(s, "sequences"))
    seqs = synopsis.read_synopsis(s, path)
    store = IndexStore(s, shared(s, "store"))
    store.build_core(seqs)
    return shown(sba.iceberg_synopsis(seqs, P(t), requirement(seqs, xi, eps), x, synopsis.read_synopsis(s, path, x), core=store), P(t))


for _t in ("XYYX", "XYZX"):

    @query(f"sba_packed_{_t.lower()}_letters", shown_sql("letters", _t, 0.5, 0.05, 0.2))
    def packed(s: SparkSession, d: str, t=_t) -> DataFrame:
        """Exact values from the packed bigram index, hits counted in batches."""
        seqs = SETS["letters"](s, d)
        core = PackedIndex.build(seqs, shared(s, "packed"), chunk=256)
        return shown(sba.iceberg_synopsis(seqs, P(t), requirement(seqs, 0.05, 0.2), 0.5, core=core, physical="batches"), P(t))


for _order, _scans, _hits in (("cold", 1, 0), ("warm", 1, 1)):

    @query(f"sba_cached_{_order}_xyyx_letters", shown_sql(*LETTERS, f", {_scans}::INT AS scans, {_hits}::INT AS hits"))
    def cached(s: SparkSession, d: str, warm=_order == "warm") -> DataFrame:
        """Hits from the lists of the synopsis: made by one scan, or found in the cache."""
        _, t, x, xi, eps = LETTERS
        seqs = SETS["letters"](s, d)
        cache = synopsis.SynopsisCache(synopsis.draw_synopsis(seqs, x))
        if warm:
            cache.fetch(P("UVVU"))
        out = shown(sba.iceberg_synopsis(seqs, P(t), requirement(seqs, xi, eps), x, lists=cache), P(t))
        return out.withColumns({"scans": F.lit(cache.scans), "hits": F.lit(cache.hits)})


@query("sba_cached_derived_xx_letters", shown_sql("letters", "XX", 0.5, 0.05, 0.2))
def derived(s: SparkSession, d: str) -> DataFrame:
    """Lists of a tied template from those of a more general one in the cache."""
    seqs = SETS["letters"](s, d)
    cache = synopsis.SynopsisCache(synopsis.draw_synopsis(seqs, 0.5))
    cache.fetch(P("XY"))
    return shown(sba.iceberg_synopsis(seqs, P("XX"), requirement(seqs, 0.05, 0.2), 0.5, lists=cache), P("XX"))


for _name, _eps, _alpha in (("accept_then_exact", 0.001, 0.95), ("estimate_only", 0.2, 0.0)):

    @query(f"sba_{_name}_xyyx_letters", f"WITH {o.result('letters', 'XYYX', 0.5, 0.05, _eps, alpha=_alpha)} SELECT x, y, round(value, 6) AS value, is_exact, verdict, k FROM res")
    def limits(s: SparkSession, d: str, eps=_eps, alpha=_alpha) -> DataFrame:
        """The two ends of the accuracy test: no accepted cell passes it, or every one does."""
        seqs = SETS["letters"](s, d)
        n = seqs.where(F.size("syms") > 0).count()
        return shown(sba.iceberg_synopsis(seqs, P("XYYX"), Requirement.from_selectivity(0.05, n, epsilon=eps, alpha=alpha), 0.5), P("XYYX"))


# Planned answers
_COUNTS = o.cuboid("user_types", "XYYX", having="count(*) >= 8")
for _strategy in ("scan", "lists", "auto"):

    @query(f"answer_{_strategy}_user_types", _COUNTS)
    def planned(s: SparkSession, d: str, strategy=_strategy) -> DataFrame:
        q = IcebergQuery(P("XYYX"), Requirement(8), "count", strategy)
        return planner.answer(SETS["user_types"](s, d), q).select("x", "y", F.col("value").cast("long").alias("value"))


for _agg, _sql, _sigma in (("sum", "sum(m)", 30_000), ("avg", "sum(m)::DOUBLE / count(*)", 3_300), ("max", "max(m)", 3_700), ("stddev", "stddev_samp(m::DOUBLE)", 300)):

    @query(f"answer_lists_{_agg}_user_types", o.cuboid("user_types", "XYYX", f"round(({_sql})::DOUBLE, 2)", having=f"{_sql} >= {_sigma}"))
    def planned_measure(s: SparkSession, d: str, agg=_agg, sigma=_sigma) -> DataFrame:
        q = IcebergQuery(P("XYYX"), Requirement(sigma), agg, "lists")
        return planner.answer(SETS["user_types"](s, d), q).select("x", "y", F.round(F.col("value").cast("double"), 2).alias("value"))


@query("answer_required_rate_letters", o.cuboid("letters", "XX", having=f"count(*) >= {o.sigma(0.8)}"))
def required(s: SparkSession, d: str) -> DataFrame:
    """A query that sizes its own sample by its requirement; at this size the rate is high and every answer within tolerance is compared by its cell."""
    seqs = SETS["letters"](s, d)
    n = seqs.where(F.size("syms") > 0).count()
    q = IcebergQuery(P("XX"), Requirement.from_selectivity(0.8, n, epsilon=0.01, theta=0.999, alpha=0.999), "count", "synopsis")
    got = planner.answer(seqs, q, "required")
    true = cb.counter_cuboid(seqs, P("XX")).withColumnRenamed("value", "true")
    near = got.join(true, "x").where(F.abs(F.col("value") - F.col("true")) <= 0.01 * F.col("true"))
    return near.select("x", F.col("true").alias("value"))


# Scans in batches, deviations, hierarchies
for _set, _t in (("letters", "XYYX"), ("letters", "XYZX"), ("user_gaps", "XYZX"), ("cust_nations", "XYYX")):
    query(f"cuboid_batches_{_t.lower()}_{_set}", o.cuboid(_set, _t))(lambda s, d, _set=_set, _t=_t: cb.counter_cuboid(SETS[_set](s, d), P(_t), physical="batches"))


@query("cuboid_stddev_xyzx_cust_priority", o.cuboid("cust_priority", "XYZX", "round(stddev_samp(m::DOUBLE), 1)"))
def deviation(s: SparkSession, d: str) -> DataFrame:
    return cb.counter_cuboid(SETS["cust_priority"](s, d), P("XYZX"), "stddev").withColumn("value", F.round(F.col("value").cast("double"), 1))


@query("cuboid_refine_xyx_letters", o.cuboid("letters", "XYX", where="x IN ('a', 'e', 'i', 'o', 'u')"))
def refined(s: SparkSession, d: str) -> DataFrame:
    levels = s.createDataFrame([(c, "vowel" if c in "aeiou" else "other") for c in "abcdefghijklmnopqrstuvwxyz"], "sym string, parent string")
    return navigate.refine(SETS["letters"](s, d), P("XYX"), levels, {"X": ["vowel"]})


# Stores
@query("store_replacement_user_types", "SELECT 'lru' AS policy, FALSE AS keeps_old, TRUE AS keeps_new, TRUE AS keeps_core UNION ALL SELECT 'lru after a fetch', TRUE, FALSE, TRUE UNION ALL SELECT 'benefit', TRUE, FALSE, TRUE")
def replacement(s: SparkSession, d: str) -> DataFrame:
    """Which of two lists stays when a budget holds the core index and one list more: the last used one, or the one used most per byte."""
    seqs = SETS["user_types"](s, d)
    rows = []
    for policy, fetched in (("lru", ()), ("lru after a fetch", ("XYZ",)), ("benefit", ("XYZ",) * 60 + ("XYX",))):
        store = IndexStore(s, shared(s, "store"), policy=policy.split()[0])
        store.build_core(seqs)
        for t in ("XYZ", "XYX"):
            store.admit(P(t), store.rebuild(P(t)))
        for t in fetched:
            store.fetch(P(t))
        store.budget = sum(e["bytes"] for e in store.manifest.values()) - 1
        store.enforce()
        rows.append((policy, *(P(t).canonical().key() in store.manifest for t in ("XYZ", "XYX", "XY"))))
    return s.createDataFrame(rows, "policy string, keeps_old boolean, keeps_new boolean, keeps_core boolean")


@query("verify_store_xyyx_letters", o.cuboid("letters", "XYYX", where="(x, y) IN (('a', 't'), ('e', 'r'), ('s', 's'))"))
def verified(s: SparkSession, d: str) -> DataFrame:
    """Three cells from the partitions of the core index that hold their bigrams."""
    store = IndexStore(s, shared(s, "store"))
    store.build_core(SETS["letters"](s, d), 32)
    cells = s.createDataFrame([("a", "t"), ("e", "r"), ("s", "s")], "x string, y string")
    return verify.verify_by_lists(cells, store, P("XYYX"), 3)


@query("measures_time_bytes_letters", "SELECT TRUE AS took_time, TRUE AS counted, TRUE AS read_less, TRUE AS all_read")
def costs(s: SparkSession, d: str) -> DataFrame:
    """Seconds of an answer, and bytes of the core index read for one cell against all of it."""
    seqs = SETS["letters"](s, d)
    store = IndexStore(s, shared(s, "store"))
    store.build_core(seqs, 32)
    seconds, rows = metrics.timed(lambda: cb.counter_cuboid(seqs, P("XX")))
    cell = s.createDataFrame([("a", "t")], "x string, y string")
    few = metrics.scanned(verify.verify_by_lists(cell, store, P("XYYX"), 1))
    whole = metrics.scanned(store.fetch(P("XY")).groupBy("x").agg(F.sum(F.size("positions"))))
    return s.createDataFrame([(seconds > 0, rows > 0, 0 < few["bytes"] < whole["bytes"] / 2, whole["bytes"] >= 0.9 * store.manifest["0-1"]["bytes"])], "took_time boolean, counted boolean, read_less boolean, all_read boolean")


@query(
    "kmv_rank_5_udaf_user_types",
    f"WITH {o.ctes('user_types', 'XYYX')}, r AS (SELECT x, y, u, row_number() OVER (PARTITION BY x, y ORDER BY u) AS rn FROM d) SELECT x, y, round(CASE WHEN count(*) <= 1 THEN count(*)::DOUBLE ELSE (count(*) - 1) / max(u) END, 6) AS estimate FROM r WHERE rn <= 5 GROUP BY x, y",
)
def ranked(s: SparkSession, d: str) -> DataFrame:
    """The estimator of a chosen rank; the smallest hashes of a cell are picked before any of them goes to Python."""
    rows = windows.pattern_rows(SETS["user_types"](s, d), P("XYYX"), ("u",))
    return synopsis.smallest(rows, P("XYYX"), 5).groupBy("x", "y").agg(F.round(udf.kmv_estimate_agg("u", F.lit(5)), 6).alias("estimate"))
