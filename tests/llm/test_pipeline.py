"""The corpus pipeline: every stage's decision against brute force, on a small table and on odd rows."""

import re

import pytest
from pyspark.sql import functions as F

from patterncube.llm import pieces, quality
from tests.llm.test_documents import CLASH, brute_classes

cp = pytest.importorskip("corpus_pipeline")
SF = "/root/testdata/sf0.001"
NAMES = ["quality", "near_duplicates", "decontamination", "personal_data", "token_ids"]


def fold(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if c.isascii() else c for c in t or ""))


def contaminated(spark, texts):
    """Places of the texts that hold ten words of an item in a row, or a whole shorter item."""
    items = [fold(r.text) for r in cp.table(spark, SF, "benchmark").collect()]
    grams = {tuple(w[k : k + min(10, len(w))]) for w in items if w for k in range(len(w) - min(10, len(w)) + 1)}
    sizes = {len(g) for g in grams}
    return {i for i, t in enumerate(texts) for w in [fold(t)] if any(tuple(w[k : k + n]) in grams for n in sizes for k in range(len(w) - n + 1))}


def test_stages(spark):
    docs = cp.documents(spark, SF)
    assert [n for n, _ in cp.STAGES] == NAMES
    kept = {r.doc_id: r for r in docs.collect()}
    for name, stage in cp.STAGES[:-1]:
        docs = stage(spark, docs, SF).persist()
        assert docs.columns == list(cp.COLUMNS)
        rows = {r.doc_id: r for r in docs.collect()}
        assert set(rows) <= set(kept) and rows
        gone = set(kept) - set(rows)
        if name == "quality":
            model = quality.learn(cp.documents(spark, SF), cp.table(spark, SF, "labels"), ~quality.held_out())
            scores = {r.doc_id: r.score for r in quality.score(cp.documents(spark, SF), model).collect()}
            assert gone == {i for i, s in scores.items() if s < quality.THRESHOLD}
            labels = {r.doc_id: r.quality for r in cp.table(spark, SF, "labels").collect()}
            assert sum(labels.get(i) == 1 for i in gone) <= 0.05 * len(kept)
            assert sum(labels.get(i) == 0 for i in rows) <= 0.05 * len(kept)
        if name == "near_duplicates":
            assert set(rows) == {i for i, (_, c) in brute_classes([(i, r.text) for i, r in kept.items()]).items() if i == c}
        if name == "decontamination":
            order = list(kept)
            assert gone == {order[k] for k in contaminated(spark, [kept[i].text for i in order])}
        if name == "personal_data":
            assert not gone and not any(re.search(r"[A-Za-z0-9]@[a-z]+\.example", r.text) for r in rows.values())
            assert all(r.n_chars == len(r.text) for r in rows.values())
        kept = rows
    last = cp.STAGES[-1][1](spark, docs, SF).collect()
    assert len(last) == len(kept) and all(r.lossless for r in last)


def test_run_is_its_stages(spark):
    """run() over all documents gives the rows of the stages one after the other, and every text decodes from its ids."""
    docs = cp.documents(spark, SF)
    for _, stage in cp.STAGES[:-1]:
        docs = stage(spark, docs, SF).persist()
    texts = {r.doc_id: r.text for r in docs.collect()}
    out = cp.run(spark, SF).collect()
    with open(pieces.default_model(), "rb") as f:
        coder = pieces.Pieces(f.read(), 0.1)
    assert {r.doc_id: coder.decode(r.token_ids) for r in out} == texts and len(out) == len(texts)
    assert all(r.n_tokens == len(r.token_ids) and r.n_chars == len(texts[r.doc_id]) for r in out)


LONG = " ".join(f"w{k % 977}" for k in range(30_000))
NEAR = " ".join(f"n{k}" for k in range(100))
ODD = [
    (1, None, "en", "s", 0),
    (1, None, "en", "s", 0),
    (2, "", None, None, None),
    (3, "one two three", "en", "s", 13),
    (4, "one two three", "en", "s", 13),
    (4, "one two three", "de", "s", 13),
    (5, LONG, "en", "s", 1),
    (6, LONG, "en", "s", 1),
    (None, "no id here at all", "en", "s", 5),
    (None, "no id here at all", "en", "s", 5),
    (None, None, None, None, None),
    (7, NEAR, "en", "s", 9),
    (7, NEAR + " end", "en", "s", 9),
    (7, "something else entirely, mail a@b.example now", "en", "s", 9),
    (8, NEAR + " fin", "en", "s", 9),
    (9, "\U0001f600 é ▁ \x00", "en", "s", 4),
    (10, "only row 10", "en", "s", 4),
]


@pytest.fixture(scope="module")
def odd(spark):
    df = spark.createDataFrame(ODD, "doc_id long, text string, lang string, source string, n_chars long")
    return df.withColumns({c: F.lit("x") for c in [*CLASH, "_node", "_odd", "_id", "_n", "_row", "n_words", "hit_words", "_digest"]}).repartition(3)


def bag(df):
    return sorted(str((r.doc_id, r.text)) for r in df.collect())


def test_quality_on_odd_rows(spark, odd):
    stage = cp.STAGES[0][1]
    got = stage(spark, odd, SF)
    assert got.columns == list(cp.COLUMNS)
    model = quality.learn(odd, cp.table(spark, SF, "labels"), ~quality.held_out())
    scored = quality.with_score(odd, model).where(F.col("quality_score") >= (quality.THRESHOLD if model is not None else 0))
    assert bag(got) == bag(scored)
    assert stage(spark, odd.limit(0), SF).count() == 0
    alone = odd.where("doc_id is null")  # no label can be used: nothing goes
    assert stage(spark, alone, SF).count() == 3


def test_near_duplicates_on_odd_rows(spark, odd):
    stage = cp.STAGES[1][1]
    got = [(r.doc_id, r.text, r.lang) for r in stage(spark, odd, SF).collect()]
    assert sorted(str(x) for x in got) == sorted(
        str(x)
        for x in [
            (1, None, "en"),
            (2, "", None),
            (3, "one two three", "en"),  # before the two rows of id 4
            (5, LONG, "en"),
            (None, "no id here at all", "en"),  # once
            (None, None, None),
            (7, "something else entirely, mail a@b.example now", "en"),
            (8, NEAR + " fin", "en"),  # its copies have a repeated id
            (9, "\U0001f600 é ▁ \x00", "en"),
            (10, "only row 10", "en"),
        ]
    )
    twice = odd.where("doc_id = 4").select(*cp.COLUMNS)
    assert [r.lang for r in stage(spark, twice, SF).collect()] == ["de"]
    assert stage(spark, odd.limit(0), SF).count() == 0


def test_decontamination_on_odd_rows(spark, odd):
    stage = cp.STAGES[2][1]
    item = cp.table(spark, SF, "benchmark").first().text
    rows = odd.unionByName(odd.where("doc_id = 10").withColumns({"doc_id": F.lit(11).cast("long"), "text": F.lit("so: " + item.upper() + " - yes")}))
    texts = [(r.doc_id, r.text) for r in rows.collect()]
    hit = contaminated(spark, [t for _, t in texts])
    assert any(i == 11 for i, _ in (texts[k] for k in hit))
    assert bag(stage(spark, rows, SF)) == sorted(str(x) for k, x in enumerate(texts) if k not in hit)
    assert stage(spark, odd.limit(0), SF).count() == 0


def test_masking_and_tokens_on_odd_rows(spark, odd):
    masked = cp.STAGES[3][1](spark, odd, SF).persist()
    assert masked.columns == list(cp.COLUMNS) and masked.count() == len(ODD)
    assert masked.where("text is null or n_chars <> length(text)").count() == 0
    assert [r.text for r in masked.where("text like 'something%'").collect()] == ["something else entirely, mail [EMAIL] now"]
    assert cp.STAGES[3][1](spark, odd.limit(0), SF).count() == 0
    for docs in (masked, odd):
        out = cp.STAGES[4][1](spark, docs, SF).collect()
        assert len(out) == len(ODD) and all(r.lossless and r.n_tokens == len(r.token_ids) for r in out)
        assert all(r.n_tokens == 0 for r in out if r.doc_id in (1, 2))
    assert cp.STAGES[4][1](spark, odd.limit(0), SF).count() == 0
