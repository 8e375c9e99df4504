"""Near-duplicate classes: MinHash banding, exact confirmation, connected components.

A document's set holds its distinct shingles of ``words`` words (fewer words: the
whole sequence is the one shingle; no words: empty, linked with nothing). Equal
sets are one class before anything else, so groups of exact copies cost one row.

Candidates share a band of universal hash minima. A bucket never yields all its
pairs: first every member is compared with the bucket's leader, and links are
confirmed on full sets. Only buckets whose members then still lie in different
components are looked at again: pairs across components whose signatures agree
enough are confirmed too, so no link between different texts is lost. A bucket
with many members outside its largest component is dealt in blocks of bounded size.

A null text has an empty set. Rows of equal id are one node; a row with a null
id keeps a null component and is kept.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bulk_word_hashes, column_bytes, cut_lineage, free_shuffles, mix, small_batches, texts, tidy, to_batch, window_hashes
from .components import components


@dataclass(frozen=True)
class NearDup:
    words: int = 5
    percent: int = 75  # links: 100 * intersection >= percent * union
    bands: int = 32
    rows: int = 4
    plausible: float = 0.55  # share of equal minima below which a pair is no candidate (5 sigma under 0.75)
    seed: int = 20_240_501

    def coefficients(self) -> tuple[np.ndarray, np.ndarray]:
        rng = np.random.default_rng(self.seed)
        n = self.bands * self.rows
        return rng.integers(1, 1 << 63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1), rng.integers(0, 1 << 63, n, dtype=np.uint64)


def shingle_set(text: bytes, words: int) -> np.ndarray:
    """Sorted distinct 64-bit shingle hashes."""
    return shingles_of([text], words)[0]


def shingles_of(raw: list[bytes], words: int) -> list[np.ndarray]:
    """The set of each text."""
    h, count = bulk_word_hashes(raw, True)
    ends = np.cumsum(count).tolist()
    return [np.unique(window_hashes(h[e - n : e], min(words, n))) if n else h[:0] for e, n in zip(ends, count.tolist(), strict=True)]


def signatures(sets: list[np.ndarray], how: NearDup) -> np.ndarray:
    """One row of minima (uint32) for each non-empty set: hash i is the high half of a_i x + b_i."""
    x = np.concatenate(sets) >> np.uint64(32)
    at = np.concatenate(([0], np.cumsum([len(s) for s in sets])))[:-1]
    a, b = how.coefficients()
    out = np.empty((len(sets), len(a)), dtype=np.uint32)
    for i in range(len(a)):
        h = x * a[i]
        h += b[i]
        h >>= np.uint64(32)
        out[:, i] = np.minimum.reduceat(h, at)
    return out


def band_keys(sig: np.ndarray, how: NearDup) -> np.ndarray:
    parts = sig.astype(np.uint64).reshape(len(sig), how.bands, how.rows)
    key = np.arange(how.bands, dtype=np.uint64)[None, :] * np.uint64(0x9E3779B97F4A7C15) + np.uint64(1)
    for r in range(how.rows):
        key = mix(key + parts[:, :, r])
    return key.view(np.int64)


_SKETCH = pa.schema([("doc_id", pa.int64()), ("n_shingles", pa.int64()), ("k1", pa.int64()), ("k2", pa.int64()), ("bands", pa.list_(pa.int64()))])


def sketches(docs: DataFrame, how: NearDup) -> DataFrame:
    """(doc_id, n_shingles, k1, k2: hash of the set, bands); an empty set has null keys and bands."""

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            ids = batch.column("doc_id").to_pylist()
            sets = shingles_of(column_bytes(batch), how.words)
            full = [k for k, s in enumerate(sets) if len(s)]
            sig = signatures([sets[k] for k in full], how) if full else None
            bands = band_keys(sig, how) if full else None
            rows = [(i, 0, None, None, None) for i in ids]
            for j, k in enumerate(full):
                key = np.frombuffer(xxhash.xxh3_128_digest(sets[k].tobytes()), dtype=np.int64)
                rows[k] = (ids[k], len(sets[k]), int(key[0]), int(key[1]), bands[j])
            yield to_batch(rows, _SKETCH)

    return docs.mapInArrow(tidy(run), "doc_id long, n_shingles long, k1 long, k2 long, bands array<long>")


#: Ids up to which the documents they name are picked by a broadcast; more are joined by shuffle.
BROADCAST_IDS = 500_000


def shingle_sets(docs: DataFrame, ids: DataFrame, how: NearDup) -> DataFrame:
    """(id, shingles): the sorted 64-bit set of each named document, as bytes."""
    few = ids.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS
    need = docs.join(F.broadcast(ids) if few else ids, "doc_id", "left_semi").select("doc_id", "text")

    def build(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([x.tobytes() for x in shingles_of(column_bytes(batch), how.words)], pa.binary())], names=["id", "shingles"])

    return need.mapInArrow(tidy(build), "id long, shingles binary")


def compact_sets(sets: DataFrame, how: NearDup) -> DataFrame:
    """(rep, sig, short): signature, and the set on the high halves of its hashes."""

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            full = [np.frombuffer(x.as_buffer(), np.uint64) for x in batch.column("shingles")]
            sig = signatures(full, how) if full else ()
            short = [(x >> np.uint64(32)).astype(np.uint32).tobytes() for x in full]
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array([x.tobytes() for x in sig], pa.binary()), pa.array(short, pa.binary())], names=["rep", "sig", "short"])

    return sets.mapInArrow(tidy(run), "rep long, sig binary, short binary")


def confirmed(sets: DataFrame, pairs: DataFrame, how: NearDup) -> DataFrame:
    """The pairs (u, v) whose full shingle sets pass the threshold."""
    left, right = sets.withColumnsRenamed({"id": "u", "shingles": "s"}), sets.withColumnsRenamed({"id": "v", "shingles": "t"})
    both = pairs.join(left, "u").join(right, "v").select("u", "v", "s", "t")

    def test(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            us, vs = batch.column("u").to_pylist(), batch.column("v").to_pylist()
            good = []
            for u, v, s, t in zip(us, vs, batch.column("s"), batch.column("t"), strict=True):
                a, b = np.frombuffer(s.as_buffer(), np.uint64), np.frombuffer(t.as_buffer(), np.uint64)
                if 100 * min(len(a), len(b)) < how.percent * max(len(a), len(b)):
                    continue
                inter = shared(a, b)
                if 100 * inter >= how.percent * (len(a) + len(b) - inter):
                    good.append((u, v))
            if good:
                yield to_batch(good, pa.schema([("u", pa.int64()), ("v", pa.int64())]))

    return both.mapInArrow(tidy(test), "u long, v long")


#: Members outside its largest component that a task holds of one bucket; a bucket with more of them is dealt in blocks.
BLOCK = 2_000
_DEALT = ("key", "block", "held", "rep", "comp", "sig", "short")


def dealt(named: DataFrame, block: int | None = None) -> DataFrame:
    """(key, block, held, rep, comp): members of buckets that hold several components, dealt to blocks.

    Members outside a bucket's largest component are held by one block each and probe
    the blocks up to their own, so a pair of them meets once; the others probe all.
    """
    block = block or BLOCK
    sizes = named.groupBy("key", "comp").agg(F.count("*").alias("n"))
    mixed = sizes.groupBy("key").agg(F.count("*").alias("c"), F.max_by("comp", "n").alias("largest"), (F.sum("n") - F.max("n")).alias("out")).where("c > 1")
    rows = named.join(mixed, "key").withColumn("blocks", F.ceil(F.col("out") / block).cast("int"))
    own = F.pmod(F.xxhash64("rep", "key"), F.col("blocks")).cast("int")
    rows = rows.withColumn("own", F.when(F.col("comp") != F.col("largest"), own))
    last = F.coalesce("own", F.col("blocks") - 1)
    return rows.withColumn("block", F.explode(F.sequence(F.lit(0), last))).select("key", "block", F.coalesce(F.col("own") == F.col("block"), F.lit(False)).alias("held"), "rep", "comp")


def _across(how: NearDup, probes: int = 256):
    """Links across the components of each bucket, from rows sorted by (key, block, not held).

    Candidates are found by signatures cut to a byte a minimum, many rows at once. Sets
    are compared on 32-bit hashes; what is near the threshold goes on to exact
    confirmation. A sure link joins two components for the rest of the block, so none
    is sought twice. A pair is looked at in the first band it shares.
    """
    schema = pa.schema([("u", pa.int64()), ("v", pa.int64())])
    least = int(np.ceil(how.plausible * how.bands * how.rows))

    def links(held: list[tuple], new: list[tuple], key: int, root: dict[int, int]) -> Iterator[tuple[int, int]]:
        def top(c: int) -> int:
            while root.get(c, c) != c:
                c = root[c]
            return c

        first = len(held)
        held = held + [x for x in new if x[0]]
        if not held:
            return
        low = np.stack([x[3] for x in held]).astype(np.uint8)
        place = {x[1]: k for k, x in enumerate(held[first:], first)}
        for x in new:
            own = x[3].astype(np.uint8)
            n = place.get(x[1], len(held)) if x[0] else len(held)  # a held row meets those before it
            if not n:
                continue
            for j in np.flatnonzero((low[:n] == own).sum(axis=1, dtype=np.uint8 if len(own) < 256 else np.int32) >= least).tolist():
                _, other, comp_o, sig_o, set_o = held[j]
                if other == x[1] or top(comp_o) == top(x[2]):
                    continue
                alike = (sig_o == x[3]).reshape(how.bands, how.rows).all(axis=1)
                if not alike.any() or band_keys(x[3][None, :], how)[0][np.argmax(alike)] != key:
                    continue
                inter, both = shared(x[4], set_o), len(x[4]) + len(set_o)
                if 100 * (inter + 2) >= how.percent * (both - inter - 2):
                    yield max(x[1], other), min(x[1], other)
                    if 100 * (inter - 2) >= how.percent * (both - inter + 2):
                        root[top(comp_o)] = top(x[2])

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, held, new, root = None, [], [], {}
        for batch in it:
            out: list[tuple[int, int]] = []
            cols = [batch.column(c) for c in _DEALT]
            for key, block, own, rep, comp, sig, raw in zip(*(c.to_pylist() for c in cols[:5]), cols[5], cols[6], strict=True):
                if (key, block) != at:
                    if new:
                        out += links(held, new, at[0], root)
                    at, held, new, root = (key, block), [], [], {}
                new.append((own, rep, comp, np.frombuffer(sig.as_buffer(), np.uint32).copy(), np.frombuffer(raw.as_buffer(), np.uint32).copy()))
                if len(new) >= probes:
                    out += links(held, new, key, root)
                    held, new = held + [x for x in new if x[0]], []
            if out:
                yield to_batch(out, schema)
        if new and (out := list(links(held, new, at[0], root))):
            yield to_batch(out, schema)

    return run


def shared(a: np.ndarray, b: np.ndarray) -> int:
    """How many values of the shorter sorted array the longer one holds."""
    if len(a) > len(b):
        a, b = b, a
    at = np.minimum(np.searchsorted(b, a), len(b) - 1)
    return int((b[at] == a).sum())


def near_duplicates(docs: DataFrame, how: NearDup = NearDup(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id (smallest id reachable), kept."""
    small_batches(docs.sparkSession)
    src = texts(docs, id_col, text_col)
    sketch = cut_lineage(sketches(src, how))
    classes = sketch.where("doc_id is not null and k1 is not null").groupBy("k1", "k2").agg(F.min("doc_id").alias("rep"))
    reps = sketch.join(classes.select(F.col("rep").alias("doc_id")), "doc_id", "left_semi")
    banded = reps.select(F.col("doc_id").alias("rep"), F.explode("bands").alias("key"))
    shared_keys = banded.groupBy("key").agg(F.count("*").alias("n"), F.min("rep").alias("lead")).where("n > 1").select("key", "lead")
    members = cut_lineage(banded.join(shared_keys, "key"))
    sets = cut_lineage(shingle_sets(src, members.select(F.col("rep").alias("doc_id")).distinct(), how))
    free_shuffles(docs.sparkSession)
    pairs = members.where("rep <> lead").select(F.col("rep").alias("u"), F.col("lead").alias("v")).distinct()
    label = components(confirmed(sets, pairs, how))
    named = members.join(label.withColumnRenamed("node", "rep"), "rep", "left").select("key", "rep", F.coalesce("component", "rep").alias("comp"))
    rows = dealt(named).join(compact_sets(sets, how), "rep").repartition("key", "block").sortWithinPartitions("key", "block", F.desc("held")).select(*_DEALT)
    more = confirmed(sets, rows.mapInArrow(tidy(_across(how)), "u long, v long").distinct(), how)
    label = components(label.select(F.col("node").alias("u"), F.col("component").alias("v")).unionByName(more))
    return (
        sketch.join(classes, ["k1", "k2"], "left")
        .join(label.withColumnRenamed("node", "rep"), "rep", "left")
        .select("doc_id", "n_shingles", F.coalesce("component", "rep", "doc_id").alias("component_id"))
        .withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
    )
