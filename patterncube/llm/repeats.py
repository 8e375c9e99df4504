"""The frame shared by the two operators that remove repeated passages.

A passage repeats if a run of ``width`` units (words or bytes) starts in two
places. Every run chooses a content-defined anchor (the smallest hash of the
grams inside it), so equal runs have equal anchors at equal offsets:

1. anchors of all documents are counted (pre-aggregated, then one shuffle);
2. places whose anchor occurs at least twice are joined back, and the stretch of
   text under each (all runs that chose it) is cut out, a task sending equal
   stretches once;
3. the stretches of one anchor meet in one batch, where the operator's own method
   finds the repeated parts exactly, for every place of each stretch;
4. the found parts go back to the documents.

An anchor with more than ``CROWD`` places never goes to one batch: its runs are
dealt by the hash of their content and counted before the shuffle, the operator's
method confirms them as stretches of their own, and they are joined back. Documents
are keyed by hashes of id and text, so repeated ids or null ids do no harm. Text is
shuffled once; its exchange is used again.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import anchors, column_bytes, cut_lineage, free_shuffles, small_batches, to_batch, window_hashes

CROWD = 50_000
BATCH_BYTES = 1 << 20


@dataclass(frozen=True)
class Units:
    """How texts are cut: ``split`` gives a text's units, ``join`` a stretch of units as bytes, ``hashes`` one hash a unit and the units of each of many texts."""

    width: int
    gram: int
    split: Callable[[bytes], object]
    join: Callable[[object], bytes]
    hashes: Callable[[list[bytes]], tuple[np.ndarray, np.ndarray]]

    def places(self, raw: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Anchors of many texts, grouped: (text, anchor hash, places in the group, spots: place, first run, last run of each)."""
        h, count = self.hashes(raw)
        ends = np.cumsum(count)
        keys, spots, per = [], [], np.zeros(len(raw), dtype=np.int64)
        for k, (e, n) in enumerate(zip(ends.tolist(), count.tolist(), strict=True)):
            if n >= self.width:
                grams = window_hashes(h[e - n : e], self.gram)
                at, first, last = anchors(grams, self.width - self.gram + 1)
                keys.append(grams[at])
                spots.append(np.stack((at, first, last), axis=1))
                per[k] = len(at)
        if not keys:
            return np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0, np.int64), np.empty((0, 3), np.int32)
        key, spot, text = np.concatenate(keys).view(np.int64), np.concatenate(spots).astype(np.int32), np.repeat(np.arange(len(raw)), per)
        order = np.lexsort((key, text))
        key, spot, text = key[order], spot[order], text[order]
        head = np.flatnonzero(np.concatenate(([True], (key[1:] != key[:-1]) | (text[1:] != text[:-1]))))
        return text[head], key[head], np.diff(np.concatenate((head, [len(key)]))), spot


def _binary(values: np.ndarray, sizes: np.ndarray) -> pa.Array:
    """Consecutive rows of an int32 matrix as one binary value per group."""
    offsets = np.concatenate(([0], np.cumsum(sizes * values.shape[1] * 4))).astype(np.int32)
    return pa.Array.from_buffers(pa.binary(), len(sizes), [None, pa.py_buffer(offsets), pa.py_buffer(np.ascontiguousarray(values))])


def _places(docs: DataFrame, units: Units) -> DataFrame:
    """One row per text and anchor, with all its spots."""
    names = ["anchor", "h1", "h2", "spots"]

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            text, key, n, spot = units.places(column_bytes(batch))
            h1, h2 = (batch.column(c).to_numpy()[text] for c in ("h1", "h2"))
            yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(h1), pa.array(h2), _binary(spot, n)], names=names)

    return docs.select("h1", "h2", "text").mapInArrow(run, "anchor long, h1 long, h2 long, spots binary")


def _counted(docs: DataFrame, units: Units) -> DataFrame:
    """Anchors that occur at least twice, and whether in very many texts."""

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            _, key, n, _ = units.places(column_bytes(batch))
            a, back = np.unique(key, return_inverse=True)
            rows, places = np.bincount(back, minlength=len(a)), np.bincount(back, n, len(a)).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(places), pa.array(rows)], names=["anchor", "n", "r"])

    counts = docs.select("text").mapInArrow(run, "anchor long, n long, r long").groupBy("anchor").agg(F.sum("n").alias("n"), F.sum("r").alias("r"))
    return counts.where("n > 1").select("anchor", (F.col("r") > CROWD).alias("crowd"))


def _key(body: bytes) -> tuple[int, int]:
    a, b = np.frombuffer(xxhash.xxh3_128_digest(body), np.int64)
    return int(a), int(b)


_CUT = pa.schema([("anchor", pa.int64()), ("k1", pa.int64()), ("k2", pa.int64()), ("off", pa.int32()), ("body", pa.binary()), ("h1", pa.int64()), ("h2", pa.int64()), ("firsts", pa.binary())])


def _stretches(marked: DataFrame, units: Units, hold: int = 4 << 20) -> DataFrame:
    """The stretches of each text, by (anchor, k1, k2: hash of the stretch) with all their places; their content goes along once a while."""

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[tuple[int, int]] = set()
        size = 0
        for batch in it:
            rows = []
            for h1, h2, text, marks in zip(batch.column("h1").to_pylist(), batch.column("h2").to_pylist(), column_bytes(batch), batch.column("marks").to_pylist(), strict=True):
                parts = units.split(text) if marks else None
                for m in marks or ():
                    if m["crowd"]:
                        continue
                    own: dict[tuple[int, bytes], list[int]] = {}
                    for at, first, last in np.frombuffer(m["spots"], np.int32).reshape(-1, 3).tolist():
                        own.setdefault((at - first, units.join(parts[first : last + units.width])), []).append(first)
                    for (off, body), firsts in own.items():
                        key = _key(body)
                        new = key not in seen
                        if new:
                            seen.add(key)
                            size += len(body)
                        rows.append((m["anchor"], *key, off, body if new else None, h1, h2, np.array(firsts, dtype=np.int32).tobytes()))
            if rows:
                yield to_batch(rows, _CUT)
            if size > hold:
                seen, size = set(), 0

    return marked.mapInArrow(run, "anchor long, k1 long, k2 long, off int, body binary, h1 long, h2 long, firsts binary")


#: Takes the stretches of whole anchors, as (anchor, off, body, n), and gives the repeated parts of each as (start, end) in units.
Engine = Callable[[list[tuple[int, int, bytes, int]]], list[list[tuple[int, int]]]]

_PARTS = pa.schema([("h1", pa.int64()), ("h2", pa.int64()), ("spans", pa.binary())])
_PARTS_SQL = "h1 long, h2 long, spans binary"


def _solved(rows: DataFrame, engine: Engine) -> DataFrame:
    """The repeated parts of documents, from rows of whole anchors in bounded batches."""

    def solve(held: dict) -> pa.RecordBatch:
        found = engine([(anchor, off, body, n) for (anchor, _, _), (off, body, _, n) in held.items()])
        out = []
        for (_, _, at, _), parts in zip(held.values(), found, strict=True):
            if parts:
                shape = np.array(parts, dtype=np.int32).ravel()
                out += [(h1, h2, (np.frombuffer(firsts, np.int32)[:, None] + shape).astype(np.int32).tobytes()) for h1, h2, firsts in at]
        return to_batch(out, _PARTS)

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple[int, int, int], list] = {}
        size, last = 0, None
        for batch in it:
            for anchor, k1, k2, off, body, h1, h2, firsts in zip(*(batch.column(c).to_pylist() for c in _CUT.names), strict=True):
                if anchor != last and size >= BATCH_BYTES:
                    yield solve(held)
                    held, size = {}, 0
                last = anchor
                one = held.get((anchor, k1, k2))
                if one is None:
                    one = held[anchor, k1, k2] = [off, None, [], 0]
                if body is not None and one[1] is None:
                    one[1] = body
                    size += len(body)
                one[2].append((h1, h2, firsts))
                one[3] += len(firsts) // 4
        if held:
            yield solve(held)

    return rows.repartition("anchor").sortWithinPartitions("anchor").mapInArrow(run, _PARTS_SQL)


_RUN = pa.schema([("run", pa.int64()), ("k1", pa.int64()), ("k2", pa.int64()), ("body", pa.binary()), *list(_PARTS)])


def _runs(marked: DataFrame, units: Units, bodies: bool) -> DataFrame:
    """The runs of anchors in very many texts: (run: hash of its units, places in the text), and with ``bodies`` hash and content of its bytes."""
    schema = _RUN if bodies else pa.schema([("run", pa.int64()), ("n", pa.int64())])

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            for h1, h2, text, marks in zip(batch.column("h1").to_pylist(), batch.column("h2").to_pylist(), column_bytes(batch), batch.column("marks").to_pylist(), strict=True):
                spots = [np.frombuffer(m["spots"], np.int32).reshape(-1, 3) for m in marks or () if m["crowd"]]
                if not spots:
                    continue
                at = np.array(sorted({r for _, first, last in np.concatenate(spots).tolist() for r in range(first, last + 1)}), dtype=np.int32)
                h = window_hashes(units.hashes([text])[0], units.width).view(np.int64)[at]
                if not bodies:
                    u, n = np.unique(h, return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(n)], schema=schema)
                    continue
                own: dict[tuple[int, bytes], list[int]] = {}
                parts = units.split(text)
                for r, x in zip(at.tolist(), h.tolist(), strict=True):
                    own.setdefault((x, units.join(parts[r : r + units.width])), []).append(r)
                yield to_batch([(x, *_key(body), body, h1, h2, np.array(firsts, dtype=np.int32).tobytes()) for (x, body), firsts in own.items()], schema)

    return marked.mapInArrow(run, f"run long, k1 long, k2 long, body binary, {_PARTS_SQL}" if bodies else "run long, n long")


def _crowded(marked: DataFrame, units: Units, engine: Engine) -> DataFrame:
    """The same for anchors in very many texts, whose stretches can't all meet in one batch.

    Their runs of ``width`` units are dealt by content instead, and counted before the
    shuffle. Equal runs become one stretch with a number of occurrences; the engine
    takes these in bounded batches, and what it finds is joined back to all places.
    """
    often = cut_lineage(_runs(marked, units, False).groupBy("run").agg(F.sum("n").alias("t")).where("t > 1").select("run"))
    places = _runs(marked, units, True).join(often, "run")
    distinct = places.groupBy("run", "k1", "k2").agg(F.sum(F.length("spans") / 4).cast("long").alias("n"), F.first("body").alias("body"))

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size = 0

        def solve() -> pa.RecordBatch:
            found = engine([(x, 0, body, n) for x, _, _, n, body in held])
            rows = [(x, k1, k2, np.array(p, dtype=np.int32).tobytes()) for (x, k1, k2, _, _), p in zip(held, found, strict=True) if p]
            return to_batch(rows, pa.schema([("run", pa.int64()), ("k1", pa.int64()), ("k2", pa.int64()), ("parts", pa.binary())]))

        for batch in it:
            for row in zip(*(batch.column(c).to_pylist() for c in ("run", "k1", "k2", "n", "body")), strict=True):
                if size >= BATCH_BYTES and held[-1][0] != row[0]:  # runs of one hash stay together
                    yield solve()
                    held, size = [], 0
                held.append(row)
                size += len(row[-1])
        if held:
            yield solve()

    solved = distinct.repartition("run").sortWithinPartitions("run").mapInArrow(run, "run long, k1 long, k2 long, parts binary")

    def place(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            spans = [(np.frombuffer(f, np.int32)[:, None] + np.frombuffer(p, np.int32)).astype(np.int32).tobytes() for f, p in zip(batch.column("spans").to_pylist(), batch.column("parts").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("h1"), batch.column("h2"), pa.array(spans, pa.binary())], schema=_PARTS)

    return places.drop("body").join(solved, ["run", "k1", "k2"]).select("h1", "h2", "spans", "parts").mapInArrow(place, _PARTS_SQL)


def _marks(src: DataFrame, units: Units) -> DataFrame:
    """(h1, h2, marks): the recurring anchors of each text, written out."""
    places = _places(src, units).join(_counted(src, units), "anchor")
    return cut_lineage(places.groupBy("h1", "h2").agg(F.collect_set(F.struct("anchor", "spots", "crowd")).alias("marks")))


def repeated_parts(docs: DataFrame, units: Units, engine: Engine, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, h1, h2, text, parts): the repeated parts of each text, lists of int32 (a, b) in units as bytes, overlapping; null for none."""
    small_batches(docs.sparkSession)
    text = F.coalesce(F.col(text_col), F.lit(""))
    src = docs.select(F.col(id_col).alias("doc_id"), text.alias("text"), F.xxhash64(id_col, text).alias("h1"), F.xxhash64(F.lit(1), text, id_col).alias("h2"))
    marks = _marks(src, units)
    free_shuffles(docs.sparkSession)
    # Both joins keep the same columns of the documents, so that the second uses the first one's exchange.
    marked = src.join(marks, ["h1", "h2"], "left").select("doc_id", "h1", "h2", "text", "marks")
    parts = _solved(_stretches(marked, units), engine)
    if marks.where(F.exists("marks", lambda m: m["crowd"])).limit(1).count():
        parts = parts.unionByName(_crowded(marked, units, engine))
    found = parts.groupBy("h1", "h2").agg(F.collect_list("spans").alias("parts"))
    return src.join(found, ["h1", "h2"], "left").select("doc_id", "h1", "h2", "text", "parts")


def runs_of(parts: list[bytes] | None) -> list[tuple[int, int]]:
    """Overlapping or touching parts as maximal runs."""
    if not parts:
        return []
    x = np.frombuffer(b"".join(parts), np.int32).reshape(-1, 2)
    x = x[np.argsort(x[:, 0], kind="stable")]
    reach = np.maximum.accumulate(x[:, 1])
    new = np.concatenate(([True], x[1:, 0] > reach[:-1]))
    head = np.flatnonzero(new)
    return list(zip(x[head, 0].tolist(), reach[np.concatenate((head[1:] - 1, [len(x) - 1]))].tolist(), strict=True))
