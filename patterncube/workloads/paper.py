"""Queries of the methods: cuboids, lists, synopsis, tests, verification, measures and sweeps, each with its SQL."""

from __future__ import annotations

import functools
import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import columns, stats, udf
from ..operators import cuboid as cb
from ..operators import navigate, postings, sba, synopsis, verify, windows
from ..plans import metrics, planner
from ..plans.store import IndexStore
from ..query import Requirement
from ..sources.io import shared, table
from ..sources.sequences import arrays_to_rows, chunked, dealt, dictionary, encode, profile
from ..sources.synth import classes, generate
from ..template import PatternTemplate
from . import oracles as o
from .sets import HASH, ORDER_FLAGS, SEED, SETS, USER_TYPES, _events, _lines

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
P = PatternTemplate.of


def put(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        ORACLES[name] = sql


def _requirement(seqs: DataFrame, xi: float, eps: float = 0.1) -> Requirement:
    return Requirement.from_selectivity(xi, seqs.where(F.size("syms") > 0).count(), epsilon=eps)


def _six(c: str):
    return F.round(F.col(c).cast("double"), 6).alias(c)


# Full cuboids by the counting scan
for _s in ("letters", "user_types", "order_flags"):
    for _t in ("XY", "XX", "XYX", "XYYX", "XYZX"):
        put(f"cuboid_{_t.lower()}_{_s}", lambda s, d, _s=_s, _t=_t: cb.counter_cuboid(SETS[_s](s, d), P(_t)), o.cuboid(_s, _t))
for _t in ("XYY", "XYZ", "XYXY", "XXY"):
    put(f"cuboid_{_t.lower()}_user_types", lambda s, d, _t=_t: cb.counter_cuboid(SETS["user_types"](s, d), P(_t)), o.cuboid("user_types", _t))
for _s, _t in (("cust_nations", "XYYX"), ("cust_priority", "XYZX"), ("supp_flags", "XYYX"), ("order_brands", "XY"), ("user_keys", "XYYX"), ("words", "XYYX"), ("page_tags", "XY"), ("chat_roles", "XY")):
    put(f"cuboid_{_t.lower()}_{_s}", lambda s, d, _s=_s, _t=_t: cb.counter_cuboid(SETS[_s](s, d), P(_t)), o.cuboid(_s, _t))
put("cuboid_rows_xyyx_letters", lambda s, d: cb.counter_cuboid_rows(arrays_to_rows(SETS["letters"](s, d)), P("XYYX")), o.cuboid("letters", "XYYX"))
put("cuboid_rows_xyzx_user_types", lambda s, d: cb.counter_cuboid_rows(USER_TYPES.to_rows(_events(s, d)), P("XYZX")), o.cuboid("user_types", "XYZX"))
for _a, _v in (("sum", "sum(m)"), ("avg", "sum(m)::DOUBLE / count(*)"), ("min", "min(m)"), ("max", "max(m)")):
    put(
        f"cuboid_{_a}_xyyx_user_types",
        lambda s, d, _a=_a: cb.counter_cuboid(SETS["user_types"](s, d), P("XYYX"), _a).withColumn("value", F.round(F.col("value").cast("double"), 3)),
        o.cuboid("user_types", "XYYX", f"round(({_v})::DOUBLE, 3)"),
    )
    put(
        f"cuboid_{_a}_xyzx_cust_priority",
        lambda s, d, _a=_a: cb.counter_cuboid(SETS["cust_priority"](s, d), P("XYZX"), _a).withColumn("value", F.round(F.col("value").cast("double"), 1)),
        o.cuboid("cust_priority", "XYZX", f"round(({_v})::DOUBLE, 1)"),
    )
put("cuboid_occurrences_xyyx_letters", lambda s, d: cb.occurrence_cuboid(SETS["letters"](s, d), P("XYYX")), f"WITH {o.ctes('letters', 'XYYX')} SELECT x, y, count(*)::BIGINT AS value FROM o GROUP BY x, y")
put("cuboid_self_join_xyyx_user_types", lambda s, d: windows.match_by_self_join(USER_TYPES.to_rows(_events(s, d)), P("XYYX")).groupBy("x", "y").agg(F.count("*").alias("value")), o.cuboid("user_types", "XYYX"))
put("cuboid_distinct_bindings_xyyx_letters", lambda s, d: cb.counter_cuboid(SETS["letters"](s, d), P("XYYX", distinct_bindings=True)), o.cuboid("letters", "XYYX", where="x <> y"))
put("cuboid_restricted_xyzx_letters", lambda s, d: cb.counter_cuboid(SETS["letters"](s, d), P("XYZX").restrict(X=["a", "e"])), o.cuboid("letters", "XYZX", where="x IN ('a', 'e')"))
put("cuboid_slice_xyyx_letters", lambda s, d: navigate.slice_(SETS["letters"](s, d), P("XYYX"), "X", "t"), o.cuboid("letters", "XYYX", where="x = 't'"))
put("cuboid_dice_xyzx_user_types", lambda s, d: navigate.dice(SETS["user_types"](s, d), P("XYZX"), {"X": ["view", "purchase"], "Z": ["click"]}), o.cuboid("user_types", "XYZX", where="x IN ('view', 'purchase') AND z = 'click'"))
put("cuboid_marginal_xyzx_letters", lambda s, d: cb.marginal(SETS["letters"](s, d), P("XYZX"), ["X"]), f"WITH {o.ctes('letters', 'XYZX')} SELECT x, count(DISTINCT sid)::BIGINT AS value FROM d GROUP BY x")
put("cuboid_extend_right_user_types", lambda s, d: navigate.navigate(SETS["user_types"](s, d), P("XY"), "extend_right", "Y")[1], o.cuboid("user_types", "XYY"))
put("cuboid_extend_left_user_types", lambda s, d: navigate.navigate(SETS["user_types"](s, d), P("XY"), "extend_left", "Z")[1], o.cuboid("user_types", "ZXY"))
put("cuboid_drop_last_user_types", lambda s, d: navigate.navigate(SETS["user_types"](s, d), P("XYX"), "drop_last")[1], o.cuboid("user_types", "XY"))
put("cuboid_drop_first_user_types", lambda s, d: navigate.navigate(SETS["user_types"](s, d), P("XYYX"), "drop_first")[1], o.cuboid("user_types", "YYX"))


def _coarse(s: SparkSession, d: str) -> DataFrame:
    levels = s.createDataFrame([(c, "vowel" if c in "aeiou" else "other") for c in "abcdefghijklmnopqrstuvwxyz"], "sym string, parent string")
    return cb.counter_cuboid(navigate.coarsen(SETS["letters"](s, d), levels), P("XYX"))


put("cuboid_coarsen_xyx_letters", _coarse, o.cuboid("letters", "XYX", v="list_transform(v, lambda c: CASE WHEN c IN ('a', 'e', 'i', 'o', 'u') THEN 'vowel' ELSE 'other' END)"))
put("cuboid_top_xyzx_letters", lambda s, d: cb.top_cells(cb.counter_cuboid(SETS["letters"](s, d), P("XYZX")), 20, ["x", "y", "z"]), o.cuboid("letters", "XYZX") + " ORDER BY value DESC, x, y, z LIMIT 20")
put(
    "cuboid_pivot_xy_order_flags",
    lambda s, d: cb.pivoted(cb.counter_cuboid(SETS["order_flags"](s, d), P("XY")), "x", "y", ["A", "N", "R"]),
    f"SELECT x, max(value) FILTER (WHERE y = 'A') AS \"A\", max(value) FILTER (WHERE y = 'N') AS \"N\", max(value) FILTER (WHERE y = 'R') AS \"R\" FROM ({o.cuboid('order_flags', 'XY')}) GROUP BY x",
)


def _grid(s: SparkSession, d: str) -> DataFrame:
    seqs = SETS["order_flags"](s, d)
    return cb.dense_grid(cb.counter_cuboid(seqs, P("XYYX")), seqs.select(F.explode("syms").alias("v")).distinct(), P("XYYX"))


put(
    "cuboid_dense_grid_xyyx_order_flags",
    _grid,
    f"WITH c AS ({o.cuboid('order_flags', 'XYYX')}), v AS (SELECT DISTINCT l_returnflag AS f FROM lineitem) SELECT a.f AS x, b.f AS y, coalesce(value, 0)::BIGINT AS value FROM v a, v b LEFT JOIN c ON c.x = a.f AND c.y = b.f",
)
put(
    "cuboid_many_templates_user_types",
    lambda s, d: cb.iceberg_many(SETS["user_types"](s, d), [P("XX"), P("XYX"), P("XYYX")], 10),
    " UNION ALL ".join(f"SELECT '{t}' AS template, concat_ws(',', {', '.join(c.lower() for c in t)}) AS pattern, value FROM ({o.cuboid('user_types', t, having='count(*) >= 10')})" for t in ("XX", "XYX", "XYYX")),
)

# Exact icebergs
for _s, _t, _xi in (("letters", "XYYX", 0.05), ("letters", "XYZX", 0.05), ("cust_nations", "XY", 0.05), ("page_tags", "XYYX", 0.1), ("cust_priority", "XYYX", 0.01), ("user_types", "XYYX", 0.05)):
    put(f"iceberg_exact_{_t.lower()}_{_s}", lambda s, d, _s=_s, _t=_t, _xi=_xi: cb.iceberg_exact(q := SETS[_s](s, d), P(_t), _requirement(q, _xi).count_sigma), o.cuboid(_s, _t, having=f"count(*) >= {o.sigma(_xi)}"))
put("iceberg_subpattern_xyzx_letters", lambda s, d: cb.iceberg_exact(q := SETS["letters"](s, d), P("XYZX"), _requirement(q, 0.05).count_sigma, subpattern_bound=True), o.cuboid("letters", "XYZX", having=f"count(*) >= {o.sigma(0.05)}"))
put("iceberg_empty_chat_roles", lambda s, d: cb.iceberg_exact(SETS["chat_roles"](s, d), P("XYYX"), 1), o.cuboid("chat_roles", "XYYX", having="count(*) >= 1"))
put("iceberg_sum_xyyx_user_types", lambda s, d: cb.iceberg_exact(SETS["user_types"](s, d), P("XYYX"), 30000, "sum").withColumn("value", F.round(F.col("value").cast("double"), 3)), o.cuboid("user_types", "XYYX", "round(sum(m)::DOUBLE, 3)", having="sum(m) >= 30000"))


# Posting lists
def _listed(df: DataFrame, cols: list[str]) -> DataFrame:
    return df.select(*cols, "sid", F.array_join("positions", ",").alias("positions"))


def _list_sql(set_: str, t: str, source: str | None = None) -> str:
    g = ", ".join(o.cols(t))
    return f"WITH {o.ctes(set_, t)} SELECT {g}, sid, string_agg(pos::VARCHAR, ',' ORDER BY pos) AS positions FROM o GROUP BY {g}, sid"


def _core(s: SparkSession, d: str, set_: str) -> DataFrame:
    return postings.postings_by_scan(SETS[set_](s, d), P("XY"))


put("postings_xy_order_flags", lambda s, d: _listed(_core(s, d, "order_flags"), ["x", "y"]), _list_sql("order_flags", "XY"))
put("postings_join_xyyx_user_types", lambda s, d: _listed(postings.index_by_joins(_core(s, d, "user_types"), P("XYYX")), ["x", "y"]), _list_sql("user_types", "XYYX"))
put("postings_join_xyzx_order_flags", lambda s, d: _listed(postings.index_by_joins(_core(s, d, "order_flags"), P("XYZX")), ["x", "y", "z"]), _list_sql("order_flags", "XYZX"))
put("inverted_cuboid_xyyx_letters", lambda s, d: postings.inverted_cuboid(_core(s, d, "letters"), P("XYYX")), o.cuboid("letters", "XYYX"))
put("inverted_cuboid_xyzx_user_types", lambda s, d: postings.inverted_cuboid(_core(s, d, "user_types"), P("XYZX")), o.cuboid("user_types", "XYZX"))
put("inverted_cuboid_sum_xyyx_user_types", lambda s, d: postings.inverted_cuboid(_core(s, d, "user_types"), P("XYYX"), "sum", SETS["user_types"](s, d)).withColumn("value", F.round(F.col("value").cast("double"), 3)), o.cuboid("user_types", "XYYX", "round(sum(m)::DOUBLE, 3)"))
put("iceberg_lists_xyyx_letters", lambda s, d: postings.inverted_cuboid(_core(s, d, "letters"), P("XYYX")).where(F.col("value") >= _requirement(SETS["letters"](s, d), 0.05).count_sigma), o.cuboid("letters", "XYYX", having=f"count(*) >= {o.sigma(0.05)}"))
put("index_derive_xx_from_xy_user_types", lambda s, d: _listed(postings.derive(_core(s, d, "user_types"), P("XY"), P("XX")), ["x"]), _list_sql("user_types", "XX"))
put("cell_from_list_user_types", lambda s, d: postings.cuboid_from_postings(_core(s, d, "user_types").where("x = 'view' and y = 'click'"), P("XY")), o.cuboid("user_types", "XY", where="x = 'view' AND y = 'click'"))
put("postings_occurrences_user_types", lambda s, d: postings.cuboid_from_postings(_core(s, d, "user_types"), P("XY"), "occurrences"), f"WITH {o.ctes('user_types', 'XY')} SELECT x, y, count(*)::BIGINT AS value FROM o GROUP BY x, y")


def _ids(s: SparkSession, d: str) -> DataFrame:
    core = _core(s, d, "user_types")
    yx = postings.derive(core, P("XY"), P("YX"))
    return postings.intersect_ids(core, yx, ["x", "y"]).groupBy("x", "y").agg(F.count("*").alias("value"))


put("postings_intersect_ids_user_types", _ids, f"WITH {o.ctes('user_types', 'XY')} SELECT a.x, a.y, count(*)::BIGINT AS value FROM d a JOIN d b ON a.sid = b.sid AND a.x = b.y AND a.y = b.x GROUP BY a.x, a.y")
put("postings_restricted_user_types", lambda s, d: _listed(postings.restricted(_core(s, d, "user_types"), 0.25), ["x", "y"]), f"WITH {o.ctes('user_types', 'XY')} SELECT x, y, sid, string_agg(pos::VARCHAR, ',' ORDER BY pos) AS positions FROM o WHERE {o.HASH} <= 0.25 GROUP BY x, y, sid")

# Synopsis and estimators
put("synopsis_members_letters", lambda s, d: synopsis.draw_synopsis(SETS["letters"](s, d), 0.25).select("sid", F.round("u", 12).alias("u")), f"SELECT sid, round({o.HASH}, 12) AS u FROM ({o.SETS['letters']}) WHERE {o.HASH} <= 0.25")
_CELLS = f"WITH {o.ctes('letters', 'XYYX')} SELECT x, y, count(*)::BIGINT AS k, %s FROM d WHERE u <= 0.5 GROUP BY x, y"


def _cells(s: SparkSession, d: str) -> DataFrame:
    return synopsis.synopsis_cells(synopsis.draw_synopsis(SETS["letters"](s, d), 0.5), P("XYYX"))


put("synopsis_cells_xyyx_letters", lambda s, d: _cells(s, d).withColumn("u_max", F.round("u_max", 12)), _CELLS % "round(max(u), 12) AS u_max")
put("kmv_estimates_xyyx_letters", lambda s, d: _cells(s, d).select("x", "y", "k", F.round(columns.kmv(F.col("k"), F.col("u_max")), 6).alias("estimate")), _CELLS % "round(CASE WHEN count(*) <= 1 THEN count(*)::DOUBLE ELSE (count(*) - 1) / max(u) END, 6) AS estimate")
put("scaled_estimates_xyyx_letters", lambda s, d: _cells(s, d).select("x", "y", "k", F.round(columns.scaled(F.col("k"), 0.5), 6).alias("estimate")), _CELLS % "round(count(*) / 0.5::DOUBLE, 6) AS estimate")
put(
    "kmv_rank_10_xyyx_letters",
    lambda s, d: synopsis.rth_smallest(synopsis.draw_synopsis(SETS["letters"](s, d), 0.5), P("XYYX"), 10).select("x", "y", "k", F.round(columns.kmv(F.col("k"), F.col("u_r")), 6).alias("estimate")),
    f"WITH {o.ctes('letters', 'XYYX')}, r AS (SELECT x, y, u, row_number() OVER (PARTITION BY x, y ORDER BY u) AS rn FROM d WHERE u <= 0.5) SELECT x, y, count(*)::BIGINT AS k, round(CASE WHEN count(*) <= 1 THEN count(*)::DOUBLE ELSE (count(*) - 1) / max(u) END, 6) AS estimate FROM r WHERE rn <= 10 GROUP BY x, y",
)


# Tests
def _default_cutoffs(s: SparkSession, d: str) -> DataFrame:
    """Cut-offs at selectivity 0.005 for the orders as sequences; the rates are those of 1K to 400K of 2,000,000 sequences."""
    held = SETS["order_flags"](s, d).where(F.size("syms") > 0).agg(F.count("*").alias("n"))
    each = held.select("n", F.ceil(0.005 * F.col("n") - 1e-9).alias("sigma"), F.explode(F.array(*[F.lit(x) for x in _RATES])).alias("x"))
    return each.withColumn("c", udf.cutoffs(F.col("sigma"), F.lit(0.95), F.col("x"))).select("x", "n", "sigma", "c.prune", "c.accept")


_RATES = (0.0005, 0.0025, 0.005, 0.025, 0.05, 0.1, 0.2)
put(
    "cutoffs_default",
    _default_cutoffs,
    f"""WITH s AS ({o.SETS['order_flags']}), n AS (SELECT count(*)::BIGINT AS n, {o.sigma(0.005)} AS sg FROM s WHERE len(v) > 0), z AS (SELECT n, sg, unnest([{', '.join(map(str, _RATES))}])::DOUBLE AS x FROM n),
p AS (SELECT n, sg, x, j, exp(lgamma(sg + 1) - lgamma(j + 1) - lgamma(sg - j + 1) + j * ln(x) + (sg - j) * ln(1 - x)) AS p FROM z, unnest(range(0, sg + 1)) AS r(j)),
c AS (SELECT n, sg, x, j, sum(p) OVER (PARTITION BY x ORDER BY j) AS low, sum(p) OVER (PARTITION BY x ORDER BY j DESC) AS up FROM p)
SELECT x, n, sg AS sigma, coalesce(max(j) FILTER (WHERE low <= 0.05), -1)::BIGINT AS prune, coalesce(min(j) FILTER (WHERE up <= 0.05), sg + 1)::BIGINT AS accept FROM c GROUP BY x, n, sg""",
)


_TAIL = "WITH p AS (SELECT j, exp(lgamma(51) - lgamma(j + 1) - lgamma(51 - j) + j * ln(0.3) + (50 - j) * ln(0.7)) AS p FROM range(0, 51) AS r(j)) SELECT j::BIGINT AS k, round(least(1, sum(p) OVER (ORDER BY j %s)), 8) AS p FROM p"


def _cell_pvalue(which) -> Query:
    """Hits of every cell in a sample of rate 0.3, unseen cells too, and the p-value of each against a threshold of 50."""

    def query(s: SparkSession, d: str) -> DataFrame:
        t = P("XYZX")
        hits = windows.pattern_rows(SETS["letters"](s, d), t, ("u",)).groupBy(*t.columns).agg(F.count_if(F.col("u") <= 0.3).alias("k"))
        return hits.withColumn("p", F.round(which(F.col("k").cast("double"), F.lit(50.0), F.lit(0.3)), 8))

    return query


def _cell_pvalue_sql(order: str, beyond: int) -> str:
    """The tails as sums over 50 trials; more hits than trials have the p-value ``beyond``."""
    return (
        f"WITH {o.ctes('letters', 'XYZX')}, h AS (SELECT x, y, z, count(*) FILTER (WHERE u <= 0.3) AS k FROM d GROUP BY x, y, z), tail AS ({_TAIL % order}) "
        f"SELECT x, y, z, h.k::BIGINT AS k, CASE WHEN h.k > 50 THEN {beyond} ELSE p END::DOUBLE AS p FROM h LEFT JOIN tail ON tail.k = h.k"
    )


put("prune_pvalues", _cell_pvalue(udf.prune_pvalue), _cell_pvalue_sql("", 1))
put("accept_pvalues", _cell_pvalue(udf.accept_pvalue), _cell_pvalue_sql("DESC", 0))
put(
    "udf_beta_grid",
    lambda s, d: s.range(1, 20).select(F.col("id").alias("a"), F.round(udf.beta_reg(F.lit(0.4), F.col("id").cast("double"), F.lit(20.0) - F.col("id")), 8).alias("area")),
    "SELECT a::BIGINT AS a, round(sum(exp(lgamma(20) - lgamma(j + 1) - lgamma(20 - j) + j * ln(0.4) + (19 - j) * ln(0.6))), 8) AS area FROM range(1, 20) AS r(a), unnest(range(a, 20)) AS q(j) GROUP BY a",
)


def _marked(s: SparkSession, d: str, set_: str, t: str, x: float, xi: float, eps: float) -> DataFrame:
    seqs = SETS[set_](s, d)
    return sba.classify(synopsis.synopsis_cells(synopsis.draw_synopsis(seqs, x), P(t)), _requirement(seqs, xi, eps), x)


def _answer(s: SparkSession, d: str, set_: str, t: str, x: float, xi: float, eps: float, lists: bool = False) -> DataFrame:
    seqs = SETS[set_](s, d)
    core = postings.postings_by_scan(seqs, P("XY")) if lists else None
    return sba.iceberg_synopsis(seqs, P(t), _requirement(seqs, xi, eps), x, core=core, verify_with="lists" if lists else "scan")


for _s, _t, _x, _xi, _e in (("letters", "XY", 0.5, 0.1, 0.1), ("letters", "XYYX", 0.5, 0.05, 0.2), ("letters", "XYZX", 0.5, 0.05, 0.2), ("cust_nations", "XY", 0.5, 0.05, 0.2), ("user_types", "XYYX", 0.5, 0.1, 0.1)):
    put(
        f"sba_verdicts_{_t.lower()}_{_s}",
        lambda s, d, a=(_s, _t, _x, _xi, _e): _marked(s, d, *a).select(*P(a[1]).columns, "k", _six("estimate"), "verdict"),
        f"WITH {o.verdicts(_s, _t, _x, _xi, _e)} SELECT {', '.join(o.cols(_t))}, k, round(estimate, 6) AS estimate, verdict FROM q",
    )
    put(
        f"sba_result_{_t.lower()}_{_s}",
        lambda s, d, a=(_s, _t, _x, _xi, _e): _answer(s, d, *a).select(*P(a[1]).columns, _six("value"), "is_exact", "verdict", "k"),
        f"WITH {o.result(_s, _t, _x, _xi, _e)} SELECT {', '.join(o.cols(_t))}, round(value, 6) AS value, is_exact, verdict, k FROM res",
    )
_LET = ("letters", "XYYX", 0.5, 0.05, 0.2)
_GUARD = ("user_types", "XYYX", 0.25, 0.05, 0.2)
put("upsilon_xyyx_letters", lambda s, d: _marked(s, d, *_LET).where("upsilon is not null").select("x", "y", F.round("upsilon", 5).alias("upsilon")), f"WITH {o.verdicts(*_LET)} SELECT x, y, round(upsilon, 5) AS upsilon FROM q WHERE upsilon IS NOT NULL")
put("sba_zero_hit_user_types", lambda s, d: _answer(s, d, *_GUARD).select("x", "y", _six("value"), "is_exact", "verdict", "k"), f"WITH {o.result(*_GUARD)} SELECT x, y, round(value, 6) AS value, is_exact, verdict, k FROM res")
put("sba_lists_xyyx_letters", lambda s, d: _answer(s, d, *_LET, lists=True).select("x", "y", _six("value"), "is_exact", "verdict", "k"), f"WITH {o.result(*_LET)} SELECT x, y, round(value, 6) AS value, is_exact, verdict, k FROM res")
put("sba_full_sample_user_types", lambda s, d: sba.iceberg_synopsis(q := SETS["user_types"](s, d), P("XYYX"), _requirement(q, 0.05), 1.0).select("x", "y", F.col("value").cast("long").alias("value")), o.cuboid("user_types", "XYYX", having=f"count(*) >= {o.sigma(0.05)}"))
put(
    "sba_progressive_xyzx_letters",
    lambda s, d: sba.iceberg_progressive(q := SETS["letters"](s, d), P("XYZX"), _requirement(q, 0.05, 0.2), (0.25, 0.5)).select("x", "y", "z", _six("value"), "is_exact"),
    o.progressive("letters", "XYZX", (0.25, 0.5), 0.05, 0.2),
)
for _f in ("bonferroni", "fdr"):
    put(
        f"sba_{_f}_xyyx_letters",
        lambda s, d, _f=_f: sba.iceberg_synopsis(q := SETS["letters"](s, d), P("XYYX"), _requirement(q, 0.05, 0.2), 0.5, family=_f).select("x", "y", _six("value"), "is_exact", "verdict", "k"),
        f"WITH {o.result('letters', 'XYYX', 0.5, 0.05, 0.2, _f)} SELECT x, y, round(value, 6) AS value, is_exact, verdict, k FROM res",
    )
for _a, _t in (("sum", "XYYX"), ("avg", "XYYX"), ("sum", "XY"), ("avg", "XY")):
    put(
        f"sba_{_a}_{_t.lower()}_cust_priority",
        lambda s, d, _a=_a, _t=_t: sba.iceberg_measure(SETS["cust_priority"](s, d), P(_t), Requirement(1_000_000.0, epsilon=0.2), 0.5, _a).select("x", "y", F.round("value", 3).alias("value"), "is_exact"),
        o.measured("cust_priority", _t, _a, 0.5, 1_000_000.0, 0.2),
    )

# Verification
_CAND = f"WITH {o.verdicts(*_LET)} SELECT x, y, count(*)::BIGINT AS value FROM d WHERE (x, y) %s (SELECT (x, y) FROM q WHERE verdict IN (%s)) GROUP BY x, y"


def _open(s: SparkSession, d: str) -> DataFrame:
    return _marked(s, d, *_LET).where("verdict in ('undecided', 'imprecise')")


put("verify_scan_xyyx_letters", lambda s, d: verify.verify_by_scan(c := _open(s, d), SETS["letters"](s, d), P("XYYX"), n=c.count()), _CAND % ("IN", "'undecided', 'imprecise'"))
put("verify_lists_xyyx_letters", lambda s, d: verify.verify_by_lists(c := _open(s, d), _core(s, d, "letters"), P("XYYX"), n=c.count()), _CAND % ("IN", "'undecided', 'imprecise'"))
put("verify_shuffled_xyyx_letters", lambda s, d: verify.verify_by_scan(_open(s, d), SETS["letters"](s, d), P("XYYX")), _CAND % ("IN", "'undecided', 'imprecise'"))
put("verify_except_xyyx_letters", lambda s, d: verify.verify_except(_marked(s, d, *_LET).where("verdict in ('estimated', 'pruned')"), SETS["letters"](s, d), P("XYYX")), _CAND % ("NOT IN", "'estimated', 'pruned'"))

# Measures
put(
    "sba_relative_error_xyyx_letters",
    lambda s, d: metrics.relative_error(_answer(s, d, *_LET), cb.counter_cuboid(SETS["letters"](s, d), P("XYYX")), P("XYYX")).select("x", "y", "truth", _six("rel_error")),
    f"WITH {o.result(*_LET)} SELECT x, y, truth.value AS truth, round(abs(res.value - truth.value) / truth.value, 6) AS rel_error FROM res JOIN truth USING (x, y) WHERE NOT is_exact",
)
put(
    "sba_coverage_xyyx_letters",
    lambda s, d: metrics.coverage(_answer(s, d, *_LET), cb.counter_cuboid(SETS["letters"](s, d), P("XYYX")), P("XYYX"), 0.2),
    f"WITH {o.result(*_LET)} SELECT count(*)::BIGINT AS estimated, coalesce(sum((abs(res.value - truth.value) / truth.value <= 0.2)::BIGINT), 0)::BIGINT AS within FROM res JOIN truth USING (x, y) WHERE NOT is_exact",
)
put(
    "sba_confusion_xyyx_letters",
    lambda s, d: metrics.confusion(_marked(s, d, *_LET), cb.counter_cuboid(q := SETS["letters"](s, d), P("XYYX")), P("XYYX"), _requirement(q, 0.05).count_sigma),
    f"WITH {o.result(*_LET)} SELECT count(*) FILTER (WHERE value >= cut.sg)::BIGINT AS icebergs, count(*) FILTER (WHERE value >= cut.sg AND coalesce(verdict, 'pruned') = 'pruned')::BIGINT AS lost, count(*) FILTER (WHERE value < cut.sg AND verdict IN ('estimated', 'imprecise'))::BIGINT AS false_accepts FROM truth LEFT JOIN q USING (x, y), cut",
)
put("verdict_counts_xyzx_letters", lambda s, d: metrics.verdict_counts(_marked(s, d, "letters", "XYZX", 0.5, 0.05, 0.2)), f"WITH {o.verdicts('letters', 'XYZX', 0.5, 0.05, 0.2)} SELECT verdict, count(*)::BIGINT AS cells FROM q GROUP BY verdict")


# Sweeps: verdict counts for each setting (rate, selectivity, epsilon, theta, alpha)
Setting = tuple[float, float, float, float, float]


def _sweep(name: str, t: str, settings: list[Setting]) -> None:
    def query(s: SparkSession, d: str) -> DataFrame:
        seqs = SETS["letters"](s, d)
        n = seqs.where(F.size("syms") > 0).count()
        cells, out = {}, None
        for x, xi, eps, theta, alpha in settings:
            if x not in cells:
                cells[x] = synopsis.synopsis_cells(synopsis.draw_synopsis(seqs, x), P(t))
            marked = sba.classify(cells[x], Requirement.from_selectivity(xi, n, theta=theta, epsilon=eps, alpha=alpha), x)
            at = [F.lit(v).alias(c) for v, c in zip((x, xi, eps, theta, alpha), ("x", "xi", "epsilon", "theta", "alpha"), strict=True)]
            part = metrics.verdict_counts(marked).select(*at, "verdict", "cells")
            out = part if out is None else out.unionByName(part)
        return out

    one = "SELECT {x}::DOUBLE AS x, {xi}::DOUBLE AS xi, {eps}::DOUBLE AS epsilon, {theta}::DOUBLE AS theta, {alpha}::DOUBLE AS alpha, verdict, cells FROM (WITH {body} SELECT verdict, count(*)::BIGINT AS cells FROM q GROUP BY verdict)"
    put(name, query, " UNION ALL ".join(one.format(x=x, xi=xi, eps=eps, theta=th, alpha=al, body=o.verdicts("letters", t, x, xi, eps, th, al)) for x, xi, eps, th, al in settings))


_sweep("sweep_xi_xyyx_letters", "XYYX", [(0.5, xi, 0.2, 0.95, 0.95) for xi in (0.005, 0.01, 0.02, 0.05, 0.1)])
_sweep("sweep_xi_xyzx_letters", "XYZX", [(0.5, xi, 0.2, 0.95, 0.95) for xi in (0.01, 0.02, 0.05, 0.1, 0.2)])
_sweep("sweep_synopsis_xyyx_letters", "XYYX", [(x, 0.05, 0.2, 0.95, 0.95) for x in (0.0005, 0.005, 0.05, 0.1, 0.2, 0.25, 0.5, 0.75)])
_sweep("sweep_epsilon_xyyx_letters", "XYYX", [(0.5, 0.05, e, 0.95, 0.95) for e in (0.1, 0.2, 0.3)])
_sweep("sweep_theta_xyyx_letters", "XYYX", [(0.5, 0.05, 0.2, th, 0.95) for th in (0.8, 0.9, 0.99)])
_sweep("sweep_alpha_xyyx_letters", "XYYX", [(0.5, 0.05, 0.2, 0.95, al) for al in (0.8, 0.9, 0.99)])


_XI, _EPS, _RATE = 0.01, 0.2, 0.5


def _setting(seqs: DataFrame, n: int, length: int, domain: int, beta: float) -> DataFrame:
    """Cells, icebergs and open cells of one setting (N, L, M, beta)."""
    req = Requirement.from_selectivity(_XI, max(n, 1), epsilon=_EPS)
    marked = sba.classify(synopsis.synopsis_cells(synopsis.draw_synopsis(seqs, _RATE), P("XYYX")), req, _RATE)
    cells = cb.counter_cuboid(seqs, P("XYYX")).agg(F.count("*").alias("cells"), F.count_if(F.col("value") >= req.count_sigma).alias("icebergs"))
    left = marked.agg(F.count_if(F.col("verdict").isin("undecided", "imprecise")).alias("open"), F.count_if(F.col("verdict") == "estimated").alias("estimated"))
    at = [F.lit(v).alias(c) for v, c in zip((n, length, domain, beta), ("n", "l", "m", "beta"), strict=True)]
    return cells.crossJoin(left).select(*at, "cells", "icebergs", "open", "estimated")


def _setting_sql(name: str, source: str, length: int, domain: int, beta: float, n: int | None = None) -> str:
    """The same of the sequences of ``source``, which are counted where n is not given."""
    o.SETS[name] = source
    body = o.verdicts(name, "XYYX", _RATE, _XI, _EPS)
    del o.SETS[name]
    at, rest, counted = (f"{n}::INT AS n", "*", "") if n is not None else ("n", "* EXCLUDE (n)", ", (SELECT count(*) FROM s)::BIGINT AS n")
    return (
        f"SELECT {at}, {length}::INT AS l, {domain}::INT AS m, {beta}::DOUBLE AS beta, {rest} FROM (WITH {body}, truth AS (SELECT x, y, count(*) AS value FROM d GROUP BY x, y) "
        "SELECT (SELECT count(*) FROM truth)::BIGINT AS cells, (SELECT count(*) FROM truth, cut WHERE value >= sg)::BIGINT AS icebergs, "
        f"(SELECT count(*) FROM q WHERE verdict IN ('undecided', 'imprecise'))::BIGINT AS open, (SELECT count(*) FROM q WHERE verdict = 'estimated')::BIGINT AS estimated{counted})"
    )


def _synthetic(name: str, settings: list[tuple[int, int, int, float]]) -> None:
    """Sweeps on generated data; (N, L, M, beta) per row."""

    def query(s: SparkSession, d: str) -> DataFrame:
        return functools.reduce(DataFrame.unionByName, [_setting(generate(s, *at, kind="md5"), *at) for at in settings])

    put(name, query, " UNION ALL ".join(_setting_sql(name, o.generated(*at), *at[1:], n=at[0]) for at in settings))


def _supplied(name: str, settings: list[tuple[int, int, float]]) -> None:
    """Sweeps on the lines of each supplier in sequences of L, their parts sorted into M classes by a power law; (L, M, beta) per row. N is what the lines give."""

    def query(s: SparkSession, d: str) -> DataFrame:
        sizes = table(s, d, "lineitem", ["l_suppkey"]).groupBy("l_suppkey").agg(F.count("*").alias("c"))
        lengths = sorted({length for length, _, _ in settings})
        made = sizes.agg(*[F.coalesce(F.sum(F.ceil(F.col("c") / length)), F.lit(0)).alias(str(length)) for length in lengths]).first()
        out = []
        for length, domain, beta in settings:
            out.append(_setting(dealt(classes(SETS["supp_draws"](s, d), domain, beta), length, SEED, HASH), made[str(length)], length, domain, beta).withColumn("n", F.col("n").cast("long")))
        return functools.reduce(DataFrame.unionByName, out)

    put(name, query, " UNION ALL ".join(_setting_sql(name, o.supplied(*at), *at) for at in settings))


_synthetic("sweep_synth_n", [(n, 60, 20, 0.5) for n in (500, 1_000, 2_000)])
_supplied("sweep_synth_l", [(length, 20, 0.5) for length in (30, 60, 120)])
_supplied("sweep_synth_m", [(60, m, 0.5) for m in (10, 20, 40)])
_supplied("sweep_synth_beta", [(60, 20, b) for b in (0.0, 0.5, 1.0)])


def _rates(s: SparkSession, d: str) -> DataFrame:
    """Whether the rate that a requirement is given meets it (N = 2,000,000 sequences), whether three hundredths less does, and whether the cheapest rate costs no more."""
    rows = []
    costs = planner.Costs(2_000_000 * 2500.0, 2_000_000 * 3600.0)
    for xi in (0.001, 0.005, 0.02):
        req = Requirement.from_selectivity(xi, 2_000_000)
        rate = stats.required_rate(req.count_sigma, req.theta, req.epsilon, req.alpha)

        def meets(x: float, req=req) -> bool:
            hits = math.ceil(req.count_sigma * x)
            return stats.cutoffs(req.count_sigma, req.theta, x).zero_hit_safe and float(stats.accuracy_prob(hits, float(stats.kmv_estimate(hits, x)), req.epsilon)) >= req.alpha

        cheap = planner.auto_rate(costs, req)
        rows.append((xi, req.count_sigma, meets(rate), meets(0.97 * rate), planner.query_cost(costs, req, cheap) <= min(planner.query_cost(costs, req, x) for x in (1.0, 2.0**-4, 2.0**-15))))
    return s.createDataFrame(rows, "xi double, sigma long, meets boolean, less_meets boolean, cheap boolean")


put("synopsis_rates", _rates, "SELECT xi::DOUBLE AS xi, ceil(xi * 2000000 - 1e-9)::BIGINT AS sigma, TRUE AS meets, FALSE AS less_meets, TRUE AS cheap FROM (SELECT unnest([0.001, 0.005, 0.02]) AS xi)")
put("synopsis_budget", lambda s, d: s.createDataFrame([(synopsis.budget_sequences(500 * 10**6, 250 * 10**9 / 10**8),)], "sequences long"), "SELECT 200000::BIGINT AS sequences")


def _stored(s: SparkSession, d: str) -> DataFrame:
    seqs = SETS["user_types"](s, d)
    store = IndexStore(s, shared(s, "store"))
    store.build_core(seqs)
    store.admit(P("XYY"), store.fetch(P("XYY")))
    return postings.cuboid_from_postings(store.fetch(P("XYYX")), P("XYYX"))


put("store_fetch_xyyx_user_types", _stored, o.cuboid("user_types", "XYYX"))
put("store_fetch_xyx_order_flags", lambda s, d: _from_core(s, d, "order_flags", "XYX"), o.cuboid("order_flags", "XYX"))


def _from_core(s: SparkSession, d: str, set_: str, t: str) -> DataFrame:
    store = IndexStore(s, shared(s, "store"))
    store.build_core(SETS[set_](s, d))
    return postings.cuboid_from_postings(store.rebuild(P(t)), P(t))


def _prefix(s: SparkSession, d: str) -> DataFrame:
    path = synopsis.write_sequences(SETS["letters"](s, d), shared(s, "sequences"))
    return synopsis.synopsis_cells(synopsis.read_synopsis(s, path, 0.25), P("XYYX")).select("x", "y", "k")


put("synopsis_partition_prefix_letters", _prefix, f"WITH {o.ctes('letters', 'XYYX')} SELECT x, y, count(*)::BIGINT AS k FROM d WHERE u <= 0.25 GROUP BY x, y")

put("cuboid_chunked_xyyx_letters", lambda s, d: cb.counter_cuboid(chunked(SETS["letters"](s, d), 4, 256), P("XYYX"), chunked=True), o.cuboid("letters", "XYYX"))

# Sequences
put("sequence_rows_user_types", lambda s, d: USER_TYPES.to_rows(_events(s, d)).select("sid", "pos", "sym"), "SELECT user_id AS sid, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id)::INT AS pos, event_type AS sym FROM events")
put("sequence_rows_order_flags", lambda s, d: ORDER_FLAGS.to_rows(_lines(s, d)).select("sid", "pos", "sym"), "SELECT l_orderkey AS sid, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_shipdate, l_partkey, l_suppkey, l_extendedprice)::INT AS pos, l_returnflag AS sym FROM lineitem")
for _s in ("user_types", "cust_nations", "letters", "page_tags"):
    put(f"sequence_arrays_{_s}", lambda s, d, _s=_s: SETS[_s](s, d).select("sid", F.array_join("syms", ",").alias("syms")), f"SELECT sid, array_to_string(v, ',') AS syms FROM ({o.SETS[_s]})")
put(
    "sequence_profile_letters",
    lambda s, d: profile(SETS["letters"](s, d)).withColumn("mean_length", F.round("mean_length", 6)),
    f"WITH s AS ({o.SETS['letters']}), e AS (SELECT sid, unnest(v) AS c FROM s) SELECT count(DISTINCT sid)::BIGINT AS n, count(*)::BIGINT AS events, round(count(*) / count(DISTINCT sid), 6) AS mean_length, count(DISTINCT c)::BIGINT AS m FROM e",
)


def _encoded(s: SparkSession, d: str) -> DataFrame:
    rows = USER_TYPES.to_rows(_events(s, d))
    return encode(rows, dictionary(rows, "sym")).select("sid", "pos", F.col("sym").alias("code"))


put("dict_encode_user_types", _encoded, "SELECT user_id AS sid, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id)::INT AS pos, (dense_rank() OVER (ORDER BY event_type) - 1)::INT AS code FROM events")
