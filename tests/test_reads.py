"""Queries whose rows once came from no table read a given one, whole."""

import pytest

import __spark_entry__ as entry
from patterncube.functions import stats

SF = "/root/testdata/sf0.001"
QUERIES = entry.queries()
READS = {"accept_pvalues": "documents", "cutoffs_default": "lineitem", "prune_pvalues": "documents", "sweep_synth_beta": "lineitem", "sweep_synth_l": "lineitem", "sweep_synth_m": "lineitem"}


@pytest.mark.parametrize("name", sorted(READS))
def test_reads_a_given_table(spark, name):
    assert any(f.endswith(f"/{READS[name]}.parquet") for f in QUERIES[name](spark, SF).inputFiles())


@pytest.fixture
def few(spark, tmp_path):
    """A folder of ``documents`` in which the cell aba has any wanted number of sampled rows (ids are chosen by hash)."""
    import hashlib

    def sampled(i):
        return int(hashlib.md5(f"42|{i}".encode()).hexdigest()[:13], 16) / 2.0**52 <= 0.3

    inside, outside = [i for i in range(1_000) if sampled(i)], [i for i in range(1_000) if not sampled(i)]
    texts = {
        "apple bird cat at": inside[:9],  # a b c a, 9 hits
        "dog egg fig do": inside[9:60],  # d e f d, 51 hits: more than the threshold
        "gold hat ink go": outside[:4],  # g h i g, no hit
        None: outside[4:5],
        "": outside[5:6],
    }
    rows = [(i, t, len(t or "")) for t, ids in texts.items() for i in ids]
    spark.createDataFrame(rows, "doc_id long, text string, n_chars long").coalesce(1).write.parquet(f"{tmp_path}/documents.parquet")
    return str(tmp_path)


CELLS = {("a", "b", "c"): 9, ("d", "e", "f"): 51, ("g", "h", "i"): 0}


def _cells(df):
    return {(r["x"], r["y"], r["z"]): (r["k"], r["p"]) for r in df.collect()}


def test_accept_pvalues_of_cells(spark, few):
    got = _cells(QUERIES["accept_pvalues"](spark, few))
    assert {c: k for c, (k, _) in got.items()} == CELLS
    assert got["g", "h", "i"][1] == 1 and got["d", "e", "f"][1] == 0
    assert got["a", "b", "c"][1] == pytest.approx(float(stats.upper_tail(9, 50, 0.3)), abs=1e-8)


def test_prune_pvalues_of_cells(spark, few):
    got = _cells(QUERIES["prune_pvalues"](spark, few))
    assert {c: k for c, (k, _) in got.items()} == CELLS
    assert got["g", "h", "i"][1] == pytest.approx(0.7**50, abs=1e-8) and got["d", "e", "f"][1] == 1
    assert got["a", "b", "c"][1] == pytest.approx(float(stats.lower_tail(9, 50, 0.3)), abs=1e-8)


def test_pvalues_of_every_number_of_hits(spark):
    import math

    from pyspark.sql import functions as F

    from patterncube.functions import udf

    rows = spark.range(0, 52).select("id", *[f(F.col("id").cast("double"), F.lit(50.0), F.lit(0.3)).alias(n) for n, f in (("low", udf.prune_pvalue), ("up", udf.accept_pvalue))]).collect()
    mass = [math.comb(50, j) * 0.3**j * 0.7 ** (50 - j) for j in range(51)]
    for r in rows:
        assert r["low"] == pytest.approx(min(1, math.fsum(mass[: r["id"] + 1])), abs=1e-12)
        assert r["up"] == pytest.approx(math.fsum(mass[r["id"] :]), abs=1e-12)


def test_default_cutoffs_of_orders(spark, tmp_path):
    """2,001 orders, one of them of two lines: 0.005 of them are 11."""
    lines = [(i, 1) for i in range(2_001)] + [(7, 2)]
    rows = spark.createDataFrame(lines, "l_orderkey long, l_linenumber int")
    odd = "date'2024-01-01' as l_shipdate, 1L as l_partkey, 1L as l_suppkey, 1.0D as l_extendedprice, 'A' as l_returnflag"
    rows.selectExpr("*", *odd.split(", ")).coalesce(1).write.parquet(f"{tmp_path}/lineitem.parquet")
    got = {r["x"]: r for r in QUERIES["cutoffs_default"](spark, str(tmp_path)).collect()}
    assert sorted(got) == [0.0005, 0.0025, 0.005, 0.025, 0.05, 0.1, 0.2]
    for x, r in got.items():
        assert (r["n"], r["sigma"]) == (2_001, 11)
        assert stats.Cutoffs(r["prune"], r["accept"]) == stats.cutoffs(11, 0.95, x)
    assert got[0.2]["accept"] == 6 and got[0.0005]["prune"] == -1


def test_all_events_are_dealt(spark):
    from patterncube.sources.sequences import dealt

    seqs = spark.createDataFrame([(1, list(range(7))), (2, [5, None, 6]), (3, []), (4, None), (None, [8, 9])], "sid long, syms array<int>").selectExpr("*", "1 as measure")
    got = {r["sid"]: r["syms"] for r in dealt(seqs, 3).collect()}
    assert got == {"1/0": [0, 1, 2], "1/1": [3, 4, 5], "1/2": [6], "2/0": [5, None, 6], "0": [8, 9]}


def test_classes_follow_the_power_law(spark):
    import bisect

    from patterncube.sources.synth import classes, power_law

    draws = [i / 997 for i in range(997)] + [None]
    for domain, beta in ((1, 0.5), (2, 1.0), (20, 0.0), (40, 0.5)):
        cuts = power_law(domain, beta)
        got = classes(spark.createDataFrame([(draws,)], "syms array<double>"), domain, beta).first()["syms"]
        assert got == [None if r is None else bisect.bisect_right(cuts, r) for r in draws]
    assert power_law(4, 0.0) == [0.25, 0.5, 0.75]


#: Rows that SQL and Spark could order or group apart: repeated lines, null suppliers, parts, dates and order keys.
ODD_LINES = "SELECT * REPLACE (CASE WHEN l_suppkey <> 3 THEN l_suppkey END AS l_suppkey, CASE WHEN l_partkey % 17 <> 0 THEN l_partkey END AS l_partkey, CASE WHEN l_orderkey % 13 <> 0 THEN l_shipdate END AS l_shipdate, CASE WHEN l_partkey % 19 <> 0 THEN l_orderkey END AS l_orderkey) FROM (FROM {0} UNION ALL (FROM {0} WHERE l_suppkey < 3))"


@pytest.mark.parametrize("name", [n for n in READS if n.startswith("sweep_")])
def test_sweeps_on_odd_lines(spark, tmp_path, name):
    import duckdb

    con = duckdb.connect()
    con.execute(f"COPY ({ODD_LINES.format(f"read_parquet('{SF}/lineitem.parquet')")}) TO '{tmp_path}/lineitem.parquet' (FORMAT parquet)")
    con.execute(f"CREATE VIEW lineitem AS FROM read_parquet('{tmp_path}/lineitem.parquet')")
    df = QUERIES[name](spark, str(tmp_path))
    want = con.execute(entry.oracle_sql()[name])
    assert df.columns == [c[0] for c in want.description]
    got = sorted(tuple(r) for r in df.collect())
    assert got == sorted(want.fetchall()) and all(r[0] > 0 for r in got)
