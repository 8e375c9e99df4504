import math

import duckdb
import pytest
from pyspark.sql import functions as F

from patterncube.functions.columns import sample_bucket, unit_hash
from patterncube import sql as surface
from patterncube.functions import stats
from patterncube.operators import cuboid, navigate, postings, sba, synopsis, verify, windows
from patterncube.plans import metrics, planner
from patterncube.plans.packed import PackedIndex
from patterncube.plans.store import IndexStore
from patterncube.query import Requirement
from patterncube.sources import io, sequences
from patterncube.sources.synth import generate
from patterncube.template import PatternTemplate
from patterncube.workloads.sets import SETS

P = PatternTemplate.of
SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted(tuple(r) for r in df.collect())


@pytest.fixture(scope="module")
def users(spark):
    return SETS["user_types"](spark, SF).persist()


@pytest.fixture(scope="module")
def letters(spark):
    return SETS["letters"](spark, SF).persist()


def test_literal_lists(spark):
    post = "x string, y string, sid string, positions array<int>"
    l1 = spark.createDataFrame([("Clarendon", "Pentagon", "s2", [1, 4]), ("Clarendon", "Pentagon", "s27", [3]), ("Clarendon", "Pentagon", "s34", [1])], post)
    l8 = spark.createDataFrame([("Clarendon", "Pentagon", s, p) for s, p in (("s1", [1, 3]), ("s27", [5]), ("s34", [16]), ("s40", [6]))], post)
    joined = postings.join_lists(l1, l8, 2, ["x", "y"]).collect()
    assert [(r.sid, r.positions) for r in joined] == [("s27", [3])]
    assert postings.cuboid_from_postings(l8, P("YX")).first()["value"] == 4


def test_passenger_rows(spark):
    log = [("s28", 4, "Clarendon"), ("s28", 7, "Pentagon"), ("s28", 9, "Pentagon"), ("s28", 10, "Clarendon"), ("s623", 1, "Pentagon"), ("s623", 9, "Wheaton")]
    ev = spark.createDataFrame(log, "sid string, t int, station string")
    seqs = sequences.SequenceSpec("sid", ("t",), "station").to_arrays(ev)
    assert rows(cuboid.counter_cuboid(seqs, P("XYYX"))) == [("Clarendon", "Pentagon", 1)]


@pytest.mark.parametrize("t", ["XY", "XX", "XYX", "XYYX", "XYZX", "XYXY", "XXY"])
def test_methods_agree(users, t):
    scan = rows(cuboid.counter_cuboid(users, P(t)))
    line = sequences.arrays_to_rows(users)
    assert scan == rows(cuboid.counter_cuboid_rows(line, P(t)))
    core = postings.postings_by_scan(users, P("XY"))
    assert scan == rows(postings.inverted_cuboid(core, P(t)))
    naive = windows.match_by_self_join(line, P(t)).groupBy(*P(t).columns).agg(F.count("*"))
    assert scan == rows(naive)


def test_null_symbols_and_short_sequences(spark):
    seqs = spark.createDataFrame([(1, 0.1, ["a", None, "a"], 1), (2, 0.2, ["a"], 1), (3, 0.3, [], 1), (4, 0.4, ["a", "b", "a"], 1)], "sid int, u double, syms array<string>, measure int")
    assert rows(cuboid.counter_cuboid(seqs, P("XYX"))) == [("a", "b", 1)]
    assert rows(cuboid.counter_cuboid(seqs, P("XY"))) == [("a", "b", 1), ("b", "a", 1)]


def test_chunks_change_nothing(letters):
    cut = sequences.chunked(letters, 4, block=50)
    assert cut.count() > letters.count()
    assert rows(cuboid.counter_cuboid(cut, P("XYYX"), chunked=True)) == rows(cuboid.counter_cuboid(letters, P("XYYX")))


def test_subpattern_bound_is_exact(letters):
    for t in ("XYYX", "XYZX"):
        assert rows(cuboid.iceberg_exact(letters, P(t), 12)) == rows(cuboid.iceberg_exact(letters, P(t), 12, subpattern_bound=True))


def test_synopsis_is_nested_and_stable(letters):
    small, large = (set(r.sid for r in synopsis.draw_synopsis(letters, x).collect()) for x in (0.2, 0.5))
    assert small < large
    assert small == set(r.sid for r in synopsis.draw_synopsis(letters.repartition(7), 0.2).collect())


def test_sample_partitions(spark, letters, tmp_path):
    path = synopsis.write_sequences(letters, str(tmp_path / "seqs"))
    part = synopsis.read_synopsis(spark, path, 0.25)
    assert "PartitionFilters: [isnotnull(ubucket" in part._jdf.queryExecution().executedPlan().toString()
    assert set(r.sid for r in part.collect()) == set(r.sid for r in synopsis.draw_synopsis(letters, 0.25).collect())
    assert rows(synopsis.read_synopsis(spark, path, 0.25, part.schema)) == rows(part)
    assert spark.range(1).select(sample_bucket(F.lit(0.0)), sample_bucket(F.lit(0.3)), sample_bucket(F.lit(0.9))).first()[:] == (24, 1, 0)


def test_hash_matches_sql(spark):
    got = [r.u for r in spark.range(200).select(unit_hash(F.col("id"), 42, "md5").alias("u")).collect()]
    want = [r[0] for r in duckdb.sql("SELECT ('0x' || substr(md5('42|' || i), 1, 13))::BIGINT / 4503599627370496.0 FROM range(200) r(i)").fetchall()]
    assert got == want
    fast = [r.u for r in spark.range(5000).select(unit_hash(F.col("id")).alias("u")).collect()]
    assert 0 <= min(fast) and max(fast) < 1 and abs(sum(fast) / 5000 - 0.5) < 0.02


def test_answers_are_sound_over_seeds(spark):
    """Verified cells are exact; pooled over seeds, few icebergs are lost and most estimates lie within epsilon."""
    t, req = P("XYZX"), Requirement(12, epsilon=0.3)
    lost = icebergs = within = estimated = 0
    for seed in range(4):
        docs = spark.read.parquet(f"{SF}/documents.parquet")
        syms = F.transform(F.regexp_extract_all("text", F.lit("[A-Za-z]+"), F.lit(0)), lambda w: F.lower(F.left(w, F.lit(1))))
        seqs = sequences.from_array(docs, "doc_id", syms, seed=seed).persist()
        truth = cuboid.counter_cuboid(seqs, t)
        true = {tuple(r)[:3]: r.value for r in truth.collect()}
        got = {(r.x, r.y, r.z): r for r in sba.iceberg_synopsis(seqs, t, req, 0.75).collect()}
        ice = {k for k, v in true.items() if v >= 12}
        icebergs += len(ice)
        lost += len(ice - set(got))
        for k, r in got.items():
            if r.is_exact:
                assert r.value == true[k] >= 12
            else:
                estimated += 1
                within += abs(r.value - true[k]) <= 0.3 * true[k]
    assert lost <= 0.05 * icebergs and within >= 0.93 * estimated > 0


def test_full_sample_is_exact(users):
    want = rows(cuboid.iceberg_exact(users, P("XYYX"), 2))
    got = sorted((r.x, r.y, int(r.value)) for r in sba.iceberg_synopsis(users, P("XYYX"), Requirement(2), 1.0).collect())
    assert got == want


def test_zero_hit_guard_finds_unseen_cells(users):
    req = Requirement(1)
    got = sorted((r.x, r.y, int(r.value)) for r in sba.iceberg_synopsis(users, P("XYYX"), req, 0.2).collect() if r.is_exact)
    true = rows(cuboid.counter_cuboid(users, P("XYYX")))
    sampled = {tuple(r)[:2] for r in sba.iceberg_synopsis(users, P("XYYX"), req, 0.2).where("not is_exact").collect()}
    assert [r for r in true if r[:2] not in sampled] == got


def test_verification_ways_agree(letters):
    cands = cuboid.counter_cuboid(letters, P("XYYX")).where("value between 5 and 15").drop("value")
    core = postings.postings_by_scan(letters, P("XY"))
    scan = rows(verify.verify_by_scan(cands, letters, P("XYYX"), n=10))
    assert scan == rows(verify.verify_by_lists(cands, core, P("XYYX"), n=10)) == rows(verify.verify_by_scan(cands, letters, P("XYYX")))
    rest = rows(verify.verify_except(cands, letters, P("XYYX")))
    assert sorted(scan + rest) == rows(cuboid.counter_cuboid(letters, P("XYYX")))


def test_cache_and_store(spark, users, tmp_path):
    cache = synopsis.SynopsisCache(users, entries=2)
    xy = cache.fetch(P("XY"))
    assert rows(cuboid.counter_cuboid(users, P("XX"))) == rows(postings.cuboid_from_postings(cache.fetch(P("XX")), P("XX")))
    assert (cache.scans, cache.hits) == (1, 1)
    cache.fetch(P("UV")), cache.fetch(P("XYX")), cache.fetch(P("XYYX"))
    assert cache.scans == 3
    cache.close()
    store = IndexStore(spark, str(tmp_path / "store"))
    store.build_core(users)
    for t in ("XX", "YX", "XYYX", "XYZX"):
        assert rows(postings.cuboid_from_postings(store.fetch(P(t)), P(t))) == rows(cuboid.counter_cuboid(users, P(t)))
    assert rows(postings.cuboid_from_postings(store.rebuild(P("XYX")), P("XYX"))) == rows(cuboid.counter_cuboid(users, P("XYX")))
    tight = IndexStore(spark, str(tmp_path / "store"), byte_budget=1)
    tight.admit(P("XYX"), xy.limit(0).select("x", "y", "sid", "u", "positions"))
    assert list(tight.manifest) == ["0-1"]


def test_plans(letters):
    plan = cuboid.counter_cuboid(letters, P("XYYX"))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1 and "Python" not in plan
    cands = cuboid.counter_cuboid(letters, P("XYYX")).drop("value").limit(5)
    assert "LeftSemi" in verify.verify_by_scan(cands, letters, P("XYYX"), n=5)._jdf.queryExecution().optimizedPlan().toString()


def test_thresholds_move_as_reported(letters):
    """A larger threshold leaves fewer cells open; the larger template has more cells."""
    n = letters.count()
    left = []
    for xi in (0.05, 0.1, 0.2):
        marked = sba.classify(synopsis.synopsis_cells(synopsis.draw_synopsis(letters, 0.5), P("XYZX")), Requirement.from_selectivity(xi, n, epsilon=0.2), 0.5)
        left.append(marked.where("verdict in ('undecided', 'imprecise')").count())
    assert left == sorted(left, reverse=True)
    assert cuboid.counter_cuboid(letters, P("XYZX")).count() > cuboid.counter_cuboid(letters, P("XYYX")).count()


def test_planner():
    costs = planner.Costs(1e12, 1.5e12)
    assert planner.choose_exact(costs) == "scan" and planner.choose_exact(costs, cached_share=0.9) == "lists"
    assert planner.choose_verify(costs, 10, 10_000) == "lists"
    req = Requirement(10_000)
    grid = {x: planner.query_cost(costs, req, x) for x in (2**-14, planner.auto_rate(costs, req), 1.0)}
    assert min(grid, key=grid.get) not in (2**-14, 1.0)


def test_measures(users):
    truth = cuboid.counter_cuboid(users, P("XYYX"))
    got = sba.iceberg_synopsis(users, P("XYYX"), Requirement(1, epsilon=0.9, alpha=0.1), 0.75)
    row = metrics.coverage(got, truth, P("XYYX"), 0.9).first()
    assert row.within <= row.estimated
    seconds, n = metrics.timed(lambda: truth)
    assert seconds > 0 and n == truth.count()


def test_generator(spark):
    a = generate(spark, 300, 40, 10, 0.5, partitions=3)
    b = generate(spark, 300, 40, 10, 0.5, partitions=5)
    assert rows(a) == rows(b)
    freq = {r.s: r.n for r in a.select(F.explode("syms").alias("s")).groupBy("s").agg(F.count("*").alias("n")).collect()}
    assert set(freq) == set(range(10)) and freq[0] > 2 * freq[9]
    mean = a.select(F.avg(F.size("syms"))).first()[0]
    assert 35 < mean < 45


def test_estimates_for_sums(spark):
    seqs = SETS["cust_priority"](spark, SF)
    got = sba.iceberg_measure(seqs, P("XYX"), Requirement(1e6, epsilon=0.5), 0.75, "sum")
    true = {(r.x, r.y): float(r.value) for r in cuboid.counter_cuboid(seqs, P("XYX"), "sum").collect()}
    for r in got.collect():
        assert abs(r.value - true[r.x, r.y]) <= (1e-6 if r.is_exact else 0.8) * true[r.x, r.y]


def test_no_measure_iceberg_is_lost(spark):
    """AVG and SUM icebergs of cells with one hit or none in the sample are found, with exact values."""
    data = [(k, (k % 10) / 10 + 0.05, [f"a{k % 40}", f"b{k % 40}", f"a{k % 40}"], 900 if k >= 40 else 1) for k in range(80)]
    data += [(1000 + k, k / 200, ["c", "d", "c"], 100 + k % 3) for k in range(200)]
    seqs = spark.createDataFrame(data, "sid int, u double, syms array<string>, measure int")
    for agg, sigma in (("avg", 400), ("sum", 850), ("avg", 50)):
        true = {(r.x, r.y): float(r.value) for r in cuboid.counter_cuboid(seqs, P("XYX"), agg).collect()}
        got = {(r.x, r.y): r for r in sba.iceberg_measure(seqs, P("XYX"), Requirement(sigma, epsilon=0.2), 0.3, agg).collect()}
        assert set(got) == {c for c, v in true.items() if v >= sigma}
        assert all(abs(r.value - true[c]) <= (1e-9 if r.is_exact else 0.2) * true[c] for c, r in got.items())
    orders = SETS["cust_priority"](spark, SF)
    for agg in ("sum", "avg"):
        true = {(r.x, r.y) for r in cuboid.counter_cuboid(orders, P("XYYX"), agg).collect() if r.value >= 1_000_000}
        got = {(r.x, r.y): r.is_exact for r in sba.iceberg_measure(orders, P("XYYX"), Requirement(1e6, epsilon=0.2), 0.5, agg).collect()}
        assert true and true <= set(got) and all(c in true for c, exact in got.items() if exact)


def test_progressive_finds_unseen_cells(letters, users):
    """Small thresholds: cells without a hit in the first or in any sample may be icebergs."""
    for seqs, t, sigma in ((letters, P("XYZX"), 2), (users, P("XYYX"), 3), (letters, P("XYYX"), 12)):
        true = {tuple(r)[:-1]: r.value for r in cuboid.counter_cuboid(seqs, t).collect()}
        got = {tuple(r[c] for c in t.columns): r for r in sba.iceberg_progressive(seqs, t, Requirement(sigma, epsilon=0.2), (0.1, 0.3)).collect()}
        want = {c for c, n in true.items() if n >= sigma}
        assert len(want - set(got)) <= 0.05 * len(want)
        assert all(r.value == true[c] for c, r in got.items() if r.is_exact)
        if sigma == 2:
            assert set(got) == want


@pytest.mark.parametrize("kind", ["string", "int", "bigint", "double", "boolean", "date", "decimal(10,2)"])
def test_icebergs_of_every_symbol_type(spark, kind, tmp_path):
    """Sampled answers equal the scan for symbols of any type, with nulls, by scan, by posting lists and by a store."""
    value = {"boolean": lambda k: k % 2 == 0, "double": lambda k: float(k) * 1e8, "date": lambda k: k}.get(kind, lambda k: k)
    lines = [(i, (i * 37 % 100) / 100, [None if (i + j) % 11 == 0 else value((i % 3) * (j % 4) % 5) for j in range(12)]) for i in range(100)]
    raw = "int" if kind == "date" else "boolean" if kind == "boolean" else "double" if kind == "double" else "bigint"
    base = spark.createDataFrame(lines, f"sid int, u double, syms array<{raw}>")
    one = (lambda c: F.date_add(F.lit("2020-01-01").cast("date"), c.cast("int"))) if kind == "date" else (lambda c: c.cast(kind))
    seqs = base.select("sid", "u", F.transform("syms", one).alias("syms"), F.lit(1).alias("measure")).persist()
    core = postings.postings_by_scan(seqs, P("XY"))
    store = IndexStore(spark, str(tmp_path / "store"))
    store.build_core(seqs, 4)
    key = lambda df: sorted((str(r[:-1]), r[-1]) for r in df)
    for t in ("XX", "XYZX"):
        want = key(tuple(r) for r in cuboid.iceberg_exact(seqs, P(t), 20).collect())
        assert want or kind != "boolean"
        for options in ({}, {"core": core}, {"core": store}):
            got = sba.iceberg_synopsis(seqs, P(t), Requirement(20, theta=0.999, epsilon=0.01), 0.7, **options).collect()
            assert all(r.is_exact for r in got)
            assert key((*r[: len(P(t).columns)], int(r.value)) for r in got) == want


def test_store_reads_only_touched_partitions(spark, letters, tmp_path):
    store = IndexStore(spark, str(tmp_path / "store"))
    store.build_core(letters, 32)
    cells = spark.createDataFrame([("a", "t")], "x string, y string")
    df = store.lists_of(P("YX"), cells.select(F.col("y"), F.col("x")), 1)
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [(bucket" in plan or "bucket" in plan.split("PartitionFilters")[1][:80]
    assert 0 < store.bytes_of(P("XY"), cells) < store.manifest["0-1"]["bytes"]
    got = verify.verify_by_lists(cells, store, P("XYYX"), 1).collect()
    assert got == cuboid.counter_cuboid(letters, P("XYYX")).where("x = 'a' and y = 't'").collect()


def test_cached_lists_give_the_same_answer(letters, users):
    for seqs, t, sigma in ((letters, P("XYYX"), 12), (users, P("XYZX").restrict(X=["view"]), 2), (letters, P("XYZX"), 12)):
        syn = synopsis.draw_synopsis(seqs, 0.5)
        cache = synopsis.SynopsisCache(syn)
        req = Requirement(sigma, epsilon=0.3)
        key = lambda df: sorted(str(r[:-2]) for r in df.collect())
        want = key(sba.iceberg_synopsis(seqs, t, req, 0.5))
        assert key(sba.iceberg_synopsis(seqs, t, req, 0.5, lists=cache)) == want and cache.scans == 1
        assert key(sba.iceberg_synopsis(seqs, t, req, 0.5, lists=cache)) == want and (cache.scans, cache.hits) == (1, 1)
        cache.close()


def test_family_of_tests(letters):
    """Bonferroni and false discovery rates: the cut-offs are stricter than those of a cell, fdr lies between."""
    cells = synopsis.synopsis_cells(synopsis.draw_synopsis(letters, 0.5), P("XYZX")).persist()
    req = Requirement(12, epsilon=0.3)
    one, many, fdr = (sba.family_cutoffs(cells, req, 0.5, f) for f in ("cell", "bonferroni", "fdr"))
    assert many.prune <= fdr.prune <= one.prune and one.accept <= fdr.accept <= many.accept
    ks = sorted((r.k for r in cells.collect()), reverse=True)
    p = [float(stats.accept_pvalue(k, 12, 0.5)) for k in ks]
    good = [i for i, v in enumerate(p) if v <= (i + 1) / len(ks) * 0.05]
    assert fdr.accept == (ks[good[-1]] if good else 13)
    truth = {tuple(r)[:3]: r.value for r in cuboid.counter_cuboid(letters, P("XYZX")).collect() if r.value >= 12}
    for family in ("bonferroni", "fdr"):
        got = {(r.x, r.y, r.z): r for r in sba.iceberg_synopsis(letters, P("XYZX"), req, 0.5, family=family).collect()}
        assert len(set(truth) - set(got)) <= 0.02 * len(truth)
        assert all(r.value == truth[c] for c, r in got.items() if r.is_exact)


def test_planner_answers_every_strategy(spark, users, tmp_path):
    users.createOrReplaceTempView("planned")
    store = IndexStore(spark, str(tmp_path / "store"))
    store.build_core(users)
    full = {a: {(r.x, r.y): float(r.value) for r in cuboid.iceberg_exact(users, P("XYYX"), 2 if a in ("count", "stddev") else 900, a).collect() if r.value is not None} for a in ("count", "sum", "avg", "min", "max", "stddev")}
    for agg, want in full.items():
        sigma = 2 if agg in ("count", "stddev") else 900
        for strategy in ("scan", "lists", "auto"):
            got = surface.iceberg(spark, "planned", "XYYX", sigma, agg, strategy, store=store)
            assert {(r.x, r.y): pytest.approx(float(r.value)) for r in got.collect()} == want
    for agg in ("sum", "avg"):
        got = {(r.x, r.y): float(r.value) for r in surface.iceberg(spark, "planned", "XYYX", 900, agg, "synopsis", x=0.5).collect()}
        assert set(got) == set(full[agg])
    got = surface.iceberg(spark, "planned", "XYYX", 2, strategy="progressive", x=0.5, theta=0.999).collect()
    assert {(r.x, r.y) for r in got} == set(full["count"])
    for agg, strategy in (("min", "synopsis"), ("sum", "progressive"), ("median", "scan")):
        with pytest.raises(ValueError):
            surface.iceberg(spark, "planned", "XYYX", 2, agg, strategy)


def test_rates_meet_their_requirement():
    for sigma in (500, 2_000, 10_000):
        x = stats.required_rate(sigma, 0.95, 0.1, 0.95)
        assert stats.cutoffs(sigma, 0.95, x).zero_hit_safe
        hits = math.ceil(sigma * x)
        assert float(stats.accuracy_prob(hits, float(stats.kmv_estimate(hits, x)), 0.1)) >= 0.95
        low = x * 0.97
        assert float(stats.accuracy_prob(math.ceil(sigma * low), float(stats.kmv_estimate(math.ceil(sigma * low), low)), 0.1)) < 0.95


def test_sums_with_a_bound_verify_seen_cells_only(spark):
    """With a true bound of the measure, or a least number of sequences, no iceberg is lost beyond theta, and nothing else is reported."""
    seqs = SETS["cust_priority"](spark, "/root/testdata/sf0.01").persist()
    most = float(seqs.agg(F.max("measure")).first()[0])
    true = {(r.x, r.y): float(r.value) for r in cuboid.counter_cuboid(seqs, P("XYYX"), "sum").collect()}
    want = {c for c, v in true.items() if v >= 8 * most}
    got = sba.iceberg_measure(seqs, P("XYYX"), Requirement(8 * most, theta=0.999, epsilon=0.2), 0.8, "sum", largest=most).collect()
    assert want and {(r.x, r.y) for r in got} == want
    n = {(r.x, r.y): r.value for r in cuboid.counter_cuboid(seqs, P("XYYX")).collect()}
    mean = {(r.x, r.y): float(r.value) for r in cuboid.counter_cuboid(seqs, P("XYYX"), "avg").collect()}
    level = sorted(mean.values())[len(mean) // 2]
    got = sba.iceberg_measure(seqs, P("XYYX"), Requirement(level, theta=0.999, epsilon=0.2), 0.8, "avg", least_count=10).collect()
    assert {(r.x, r.y) for r in got} == {c for c, v in mean.items() if v >= level and n[c] >= 10}


def test_hierarchies(spark, letters, monkeypatch):
    levels = spark.createDataFrame([(c, "vowel" if c in "aeiou" else "other") for c in "abcdefghijklmnopqrstuvwxy"] + [("a", "vowel")], "sym string, parent string")
    by_map = rows(cuboid.counter_cuboid(navigate.coarsen(letters, levels), P("XYX")))
    monkeypatch.setattr(navigate, "MAPPED_SYMBOLS", 3)
    assert rows(cuboid.counter_cuboid(navigate.coarsen(letters, levels), P("XYX"))) == by_map
    fine = rows(navigate.refine(letters, P("XYX"), levels, {"X": ["vowel"]}))
    assert fine == [r for r in rows(cuboid.counter_cuboid(letters, P("XYX"))) if r[0] in "aeiou"]


def test_no_shared_folder_on_a_cluster():
    class Conf:
        get = staticmethod(lambda name: None)

    class Context:
        master, getConf, getCheckpointDir = "spark://host:7077", staticmethod(lambda: Conf), staticmethod(lambda: None)

    class Session:
        sparkContext = Context

    with pytest.raises(RuntimeError):
        io.shared_folder(Session)


def test_driver_and_distributed_answers_agree(letters, monkeypatch):
    req = Requirement(12, epsilon=0.3)
    key = lambda df: sorted((r.x, r.y, r.z, round(r.value, 9), r.is_exact, r.verdict, r.k) for r in df.collect())
    fast = key(sba.iceberg_synopsis(letters, P("XYZX"), req, 0.75))
    monkeypatch.setattr(verify, "BROADCAST_CELLS", 0)
    assert key(sba.iceberg_synopsis(letters, P("XYZX"), req, 0.75)) == fast
    monkeypatch.setattr(sba, "DRIVER_CELLS", 0)
    assert key(sba.iceberg_synopsis(letters, P("XYZX"), req, 0.75)) == fast


def test_variables_named_as_columns(users, tmp_path, spark):
    """Templates whose variables are named like columns of results: (Z, U) is (X, Y)."""
    want = rows(cuboid.counter_cuboid(users, P("XYZX")))
    for t in (P("UKNU"), P("sid", "value", "pos", "sid")):
        assert rows(cuboid.counter_cuboid(users, t)) == want
        assert rows(cuboid.counter_cuboid(users, t, physical="batches")) == want
        core = postings.postings_by_scan(users, P("ZU"))
        assert rows(postings.inverted_cuboid(postings.named(core, P("ZU"), P("XY")), t)) == want
        got = sba.iceberg_synopsis(users, t, Requirement(1), 1.0).collect()
        assert sorted((*r[: len(t.columns)], int(r.value)) for r in got) == want


def test_batches_agree_with_rows(spark, letters, users):
    """Counting whole batches gives the cells of the row expressions: nulls, empty and short sequences, slices, distinct bindings."""
    odd = spark.createDataFrame([(1, 0.1, ["a", None, "a", "a"], 1), (2, 0.2, ["a"], 1), (3, 0.3, [], 1), (4, 0.4, None, 1), (5, 0.5, ["a", "b", "b", "a"] * 3, 1)], "sid int, u double, syms array<string>, measure int")
    for seqs in (odd, letters, users, letters.limit(0)):
        for t in (P("X"), P("XY"), P("XX"), P("XYYX"), P("XYZX"), P("XYZX").restrict(X=["a", "view"]), P("XYXY", distinct_bindings=True), P("XYYX").restrict(Y=["nothing"])):
            assert rows(cuboid.counter_cuboid(seqs, t, physical="batches")) == rows(cuboid.counter_cuboid(seqs, t))
            one = sorted(tuple(r) for r in synopsis.synopsis_cells(seqs, t).collect())
            assert sorted(tuple(r) for r in synopsis.synopsis_cells(seqs, t, physical="batches").collect()) == one
    with pytest.raises(ValueError):
        cuboid.counter_cuboid(odd, P("XY"), "sum", physical="batches")


def test_packed_lists(spark, letters, users, tmp_path):
    """Packed lists count every candidate as the scan does, over chunk bounds and for each template."""
    for k, (seqs, chunk) in enumerate(((letters, 16), (users, 4), (letters, 4096))):
        index = PackedIndex.build(seqs, str(tmp_path / f"i{k}"), chunk)
        for t in (P("XY"), P("XX"), P("XYX"), P("XYYX"), P("XYZX"), P("UVWU")):
            cells = cuboid.counter_cuboid(seqs, t)
            some = [r for r in cells.collect() if hash(str(r)) % 3 == 0][:300]
            if some:
                cands = spark.createDataFrame([tuple(r)[:-1] for r in some], cells.drop("value").schema)
                assert rows(index.counts(cands, t, len(some))) == sorted(tuple(r) for r in some)
    with pytest.raises(ValueError):
        index.counts(cands, P("XY"), 1_000_000)


def test_benefit_keeps_what_is_used_per_byte(spark, users, tmp_path):
    store = IndexStore(spark, str(tmp_path / "store"), policy="benefit")
    store.build_core(users)
    for t in ("XYZ", "XYX", "XXY"):
        store.admit(P(t), store.rebuild(P(t)))
    for _ in range(50):
        store.fetch(P("XYZ"))
    store.fetch(P("XYX"))
    rank = {t: (store.manifest[P(t).canonical().key()]["uses"] + 1) / store.manifest[P(t).canonical().key()]["bytes"] for t in ("XYZ", "XYX", "XXY")}
    store.budget = sum(e["bytes"] for e in store.manifest.values()) - 1
    store.enforce()
    gone = [t for t in rank if P(t).canonical().key() not in store.manifest]
    assert gone == [min(rank, key=rank.get)] and "0-1" in store.manifest
    with pytest.raises(ValueError):
        IndexStore(spark, str(tmp_path / "x"), policy="random")


def test_generator_with_returns(spark):
    from patterncube.sources.synth import generate_returns

    a = generate_returns(spark, 2_000, 40, 10, 0.5, returning=0.5, partitions=3)
    b = generate_returns(spark, 2_000, 40, 10, 0.5, returning=0.5, partitions=5, rows=100)
    assert rows(a) == rows(b)
    line = [r.syms for r in a.collect()]
    assert 37 < sum(map(len, line)) / len(line) < 43 and {x for s in line for x in s} == set(range(10))
    same = sum(s[i] in s[max(0, i - 3) : i] for s in line for i in range(3, len(s))) / sum(len(s) - 3 for s in line)
    assert 0.5 < same < 0.75


def test_scan_measures(spark, tmp_path):
    spark.range(1000).withColumn("p", F.col("id") % 4).write.partitionBy("p").parquet(str(tmp_path / "t"))
    df = spark.read.parquet(str(tmp_path / "t"))
    whole = metrics.scanned(df.groupBy("p").count())
    part = metrics.scanned(df.where("p = 1").agg(F.sum("id")))
    assert whole["rows"] == 1000 and part["rows"] == 250 and 0 < part["bytes"] < whole["bytes"] and part["files"] < whole["files"]
    assert metrics.bytes_read(df) >= whole["bytes"] * 0.9
