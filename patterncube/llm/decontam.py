"""Benchmark decontamination with one automaton over normalised test items.

An item's windows are its runs of ``width`` consecutive words (an item of fewer
words, but not none, is one window). The automaton holds the words of each item
once, as blocks of half a window side by side: every window contains a whole
block. A document is normalised once and scanned once; where a block ends, the
windows around it are looked up by hash and confirmed word by word. Hits are
carried back to the original offsets.

The items go to the workers, who compile them once each, while their text is
under ``shard_bytes``, which bounds the automaton's nodes. A larger set is split
into shards by hash, each scanned with an automaton of its own, and the hits are
united by digest of the text; the answers are the same, a row for each input row.

Nulls and empty texts have no words and no hits; repeated items or documents are
treated row by row; an empty benchmark leaves every document clean.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import ahocorasick
import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import column_bytes, extended, kept, mix, small_batches, tidy, to_batch, window_hashes

#: Bytes that are no word bytes (00-2F, 3A-60 after lower-casing, 7B-7F) become a space.
_FOLD = bytes(b + 32 if 65 <= b <= 90 else b if b >= 128 or 48 <= b <= 57 or 97 <= b <= 122 else 32 for b in range(256))
_WORD = re.compile(rb"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+")


def words(text: bytes) -> list[bytes]:
    return text.translate(_FOLD).split()


@dataclass
class Compiled:
    """Items as an automaton of blocks and short items, and their windows by hash.

    The automaton's values are (bytes, words, item index of a short item or -1). A
    window's words are ``words[at : at + width]``; windows of one hash stand together.
    """

    names: list[str | None]
    width: int
    automaton: ahocorasick.Automaton
    vocabulary: dict[bytes, int] = field(default_factory=dict)
    words: np.ndarray = field(default_factory=lambda: np.empty(0, np.int64))
    keys: np.ndarray = field(default_factory=lambda: np.empty(0, np.uint64))  # sorted hashes of windows
    at: np.ndarray = field(default_factory=lambda: np.empty(0, np.int64))
    owner: np.ndarray = field(default_factory=lambda: np.empty(0, np.int64))


def _hashes(ids: np.ndarray, width: int) -> np.ndarray:
    return window_hashes(mix(ids.astype(np.uint64) + np.uint64(1)), width)


def compile_items(items: list[tuple[str | None, bytes]], width: int) -> Compiled | None:
    """None if no item has a word."""
    block = (width + 1) // 2
    out = Compiled([name for name, _ in items], width, ahocorasick.Automaton())
    short: dict[bytes, set[int]] = {}
    blocks: set[bytes] = set()
    number = out.vocabulary
    ids, keys, at, owner, size = [], [], [], [], 0
    for k, (_, text) in enumerate(items):
        w = words(text)
        if len(w) >= width:
            blocks.update(b" " + b" ".join(w[i : i + block]) + b" " for i in range(0, len(w) - block + 1, block))
            own = np.array([number.setdefault(x, len(number) + 1) for x in w], dtype=np.int64)
            h = _hashes(own, width)
            ids.append(own), keys.append(h), at.append(size + np.arange(len(h))), owner.append(np.full(len(h), k))
            size += len(own)
        elif w:
            short.setdefault(b" " + b" ".join(w) + b" ", set()).add(k)
    if not blocks and not short:
        return None
    for key in blocks | short.keys():
        out.automaton.add_word(key.decode("latin-1"), (len(key), key.count(b" ") - 1, key in blocks, tuple(short.get(key, ()))))
    out.automaton.make_automaton()
    if ids:
        out.words, key = np.concatenate(ids), np.concatenate(keys)
        order = np.argsort(key, kind="stable")
        out.keys, out.at, out.owner = key[order], np.concatenate(at)[order], np.concatenate(owner)[order]
    return out


def scan(text: bytes, items: Compiled | None) -> tuple[int, np.ndarray, set[int]]:
    """(number of words, sorted indexes of hit words, items with hits)."""
    w = words(text)
    none = np.empty(0, dtype=np.int64)
    if not w or items is None:
        return len(w), none, set()
    hits = list(items.automaton.iter((b" " + b" ".join(w) + b" ").decode("latin-1")))
    if not hits:
        return len(w), none, set()
    starts = np.concatenate(([0], np.cumsum(np.fromiter(map(len, w), np.int64, len(w)) + 1)))
    first = np.searchsorted(starts, np.array([end - size + 1 for end, (size, *_) in hits]))
    edge, found = np.zeros(len(w) + 1, dtype=np.int64), set()
    around = []
    for at, (_, (_, n, block, owners)) in zip(first.tolist(), hits, strict=True):
        if owners:
            edge[at] += 1
            edge[at + n] -= 1
            found.update(owners)
        if block:
            around.append(at)
    for at, owner in _confirmed(w, np.array(around, dtype=np.int64), items):
        np.add.at(edge, at, 1)
        np.add.at(edge, at + items.width, -1)
        found.update(np.unique(owner).tolist())
    return len(w), np.flatnonzero(np.cumsum(edge[:-1]) > 0), found


def _confirmed(w: list[bytes], around: np.ndarray, items: Compiled) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(places, items) of the item windows among the windows around blocks found at the given words."""
    width, block = items.width, (items.width + 1) // 2
    if not len(around) or len(w) < width:
        return
    at = np.unique(around[:, None] - np.arange(width - block + 1))
    at = at[(at >= 0) & (at + width <= len(w))]
    lo, hi = int(at.min(initial=len(w))), int(at.max(initial=-1)) + width
    if lo >= hi:
        return
    get = items.vocabulary.get
    own = np.array([get(x, 0) for x in w[lo:hi]], dtype=np.int64)
    h = _hashes(own, width)[at - lo]
    a, b = np.searchsorted(items.keys, h, "left"), np.searchsorted(items.keys, h, "right")
    most = int((b - a).max(initial=0))
    for k in range(most):  # the windows of one hash, one after the other: all of them hold the same words but for collisions
        go = np.flatnonzero(a + k < b)
        e = a[go] + k
        same = (own[(at[go] - lo)[:, None] + np.arange(width)] == items.words[items.at[e][:, None] + np.arange(width)]).all(axis=1)
        yield at[go][same], items.owner[e[same]]


def compiled(items: list[tuple[str | None, bytes]], key: tuple) -> Compiled | None:
    """Compiled once a worker, until another operator's task comes; ``key`` is a digest of the items and the width."""
    return kept(("items", *key), lambda: compile_items(items, key[1]))


def _spans_of(text: bytes) -> tuple[list[tuple[int, int]], np.ndarray]:
    """Byte spans of the words, and the code points before each byte."""
    points = np.concatenate(([0], np.cumsum((np.frombuffer(text, np.uint8) & 0xC0) != 0x80)))
    return [m.span() for m in _WORD.finditer(text)], points


def original_spans(text: bytes, hit: np.ndarray) -> list[dict]:
    """Hit words as maximal runs of code-point offsets (end exclusive) in the original text."""
    if not len(hit):
        return []
    at, points = _spans_of(text)
    runs = np.split(hit, np.flatnonzero(np.diff(hit) > 1) + 1)
    return [{"start": int(points[at[r[0]][0]]), "end": int(points[at[r[-1]][1]])} for r in runs]


def _shards(items: DataFrame, shard_bytes: int, item_col: str, text_col: str) -> list[Callable[[], tuple]]:
    """For each shard of the items, a call that brings it to the driver and broadcasts it: (broadcast, digest)."""
    spark = items.sparkSession
    bench = items.select(F.col(item_col).cast("string").alias("item"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    total = bench.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(1, -(-total // shard_bytes))

    def bring(k: int) -> tuple:
        part = bench if n == 1 else bench.where(F.pmod(F.xxhash64("item", "text"), F.lit(n)) == k)
        rows = sorted(((r.item, r.text.encode()) for r in part.collect()), key=lambda r: (r[0] or "", r[1]))
        digest = xxhash.xxh3_128()
        for name, text in rows:
            digest.update(f"{name}|{len(text)}|".encode() + text)
        return spark.sparkContext.broadcast(rows), digest.intdigest()

    return [lambda k=k: bring(k) for k in range(n)]


_HIT = pa.schema([("digest", pa.binary()), ("hits", pa.list_(pa.int32())), ("item_ids", pa.list_(pa.string()))])


def _shard_hits(src: DataFrame, shard: tuple, width: int) -> DataFrame:
    """(digest of the text, hit words, item ids) of texts with a hit."""
    held, digest = shard

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        items = compiled(held.value, (digest, width))
        for batch in it:
            rows = []
            for text in column_bytes(batch):
                _, hit, found = scan(text or b"", items)
                if len(hit):
                    rows.append((xxhash.xxh3_128_digest(text), hit, _names(items, found)))
            if rows:
                yield to_batch(rows, _HIT)

    return src.select("text").mapInArrow(tidy(run, keeps=True), "digest binary, hits array<int>, item_ids array<string>")


def _names(items: Compiled | None, found: set[int]) -> list[str]:
    return sorted({items.names[k] for k in found if items.names[k] is not None}) if found else []


def _digested(df: DataFrame, text_col: str) -> DataFrame:
    """The rows with the digest of their text added as ``_digest``."""
    return extended(df, lambda batch: [pa.array([xxhash.xxh3_128_digest(t or b"") for t in column_bytes(batch, text_col)], pa.binary())], f"{_DIGEST} binary")


def _united(src: DataFrame, shards: list, width: int) -> DataFrame:
    """(digest, hits, item_ids) of the different texts that any shard hits."""
    both = None
    for bring in shards:
        part = _shard_hits(src, bring(), width).dropDuplicates(["digest"])
        both = part if both is None else both.unionByName(part)
    whole = lambda c: F.array_sort(F.array_distinct(F.flatten(F.collect_list(c)))).alias(c)
    return both.groupBy(F.col("digest").alias("_digest")).agg(whole("hits"), whole("item_ids"))


#: What a scan gives for each text: words, hit words, item ids.
Found = list[tuple[int, np.ndarray, list[str]]]
_DIGEST, _HITS, _ITEMS = "__text_digest__", "__hit_words__", "__item_ids__"


def _scanned(docs: DataFrame, shards: list, width: int, text_col: str, columns: Callable[[list[bytes], Found], list[pa.Array]], names: str, drop: tuple[str, ...] = ()) -> DataFrame:
    """The rows with the columns made of what the scan of each text gives; one map over the rows if there is one shard."""
    small_batches(docs.sparkSession)
    if len(shards) == 1:
        held, digest = shards[0]()

        def add(batch: pa.RecordBatch) -> list[pa.Array]:
            own = compiled(held.value, (digest, width))
            raw = [t or b"" for t in column_bytes(batch, text_col)]
            return columns(raw, [(n, hit, _names(own, found)) for n, hit, found in (scan(t, own) for t in raw)])

        return extended(docs, add, names, drop, keeps=True)
    found = _united(docs.select(F.col(text_col).alias("text")), shards, width).withColumnsRenamed({"_digest": _DIGEST, "hits": _HITS, "item_ids": _ITEMS})
    marked = _digested(docs, text_col).join(found, _DIGEST, "left")

    def place(batch: pa.RecordBatch) -> list[pa.Array]:
        raw = [t or b"" for t in column_bytes(batch, text_col)]
        some = zip(raw, batch.column(_HITS).to_pylist(), batch.column(_ITEMS).to_pylist(), strict=True)
        return columns(raw, [(len(words(t)), np.array(h or [], dtype=np.int64), i or []) for t, h, i in some])

    return extended(marked, place, names, (*drop, _DIGEST, _HITS, _ITEMS))


def with_hits(docs: DataFrame, items: DataFrame, width: int = 10, text_col: str = "text", shard_bytes: int = 4 << 20, item_col: str = "item_id", item_text_col: str = "text") -> DataFrame:
    """The rows with n_hit_words added (a column of this name is replaced): words inside item windows."""
    shards = _shards(items, shard_bytes, item_col, item_text_col)
    return _scanned(docs, shards, width, text_col, lambda raw, rows: [pa.array([len(h) for _, h, _ in rows], pa.int64())], "n_hit_words long")


def find_contamination(docs: DataFrame, items: DataFrame, width: int = 10, shard_bytes: int = 4 << 20, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", spans: bool = True) -> DataFrame:
    """One row per document: doc_id, n_words, hit_words (word indexes), item_ids (sorted as strings) and spans (original offsets)."""
    src = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    span = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))

    def columns(raw: list[bytes], rows: Found) -> list[pa.Array]:
        out = [pa.array([n for n, *_ in rows], pa.int64()), pa.array([h for _, h, _ in rows], pa.list_(pa.int32())), pa.array([i for *_, i in rows], pa.list_(pa.string()))]
        return out + ([pa.array([original_spans(t, h) for t, (_, h, _) in zip(raw, rows, strict=True)], span)] if spans else [])

    names = "n_words long, hit_words array<int>, item_ids array<string>" + (", spans array<struct<start:long,end:long>>" if spans else "")
    return _scanned(src, _shards(items, shard_bytes, item_col, item_text_col), width, "text", columns, names, ("text",))


def contamination_report(docs: DataFrame, items: DataFrame, width: int = 10, shard_bytes: int = 4 << 20) -> DataFrame:
    """The digest columns of op5."""
    return find_contamination(docs, items, width, shard_bytes, spans=False).select(
        "doc_id",
        "n_words",
        F.size("hit_words").cast("long").alias("n_hit"),
        F.size("item_ids").cast("long").alias("n_items"),
        F.sha2(F.array_join("item_ids", ","), 256).alias("items_sha256"),
        (F.size("hit_words") > 0).alias("contaminated"),
    )
