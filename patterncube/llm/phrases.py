"""Removal of repeated phrases with sharded Aho-Corasick automata.

Recurring passages are confirmed first: in the stretches that share an anchor
(see ``repeats``), runs of ``width`` words that occur twice, byte for byte, make up
maximal passages. The passages of a batch of anchors are compiled into one automaton of
bounded size (a shard), and the stretches of all documents that can hold them are
streamed through it; every located passage, word-aligned, is a repeated part.

A null text has no words. Documents of fewer than ``width`` words, and empty
tables, have no repeated part.
"""

from __future__ import annotations

from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import bulk_word_hashes, column_bytes, sha256_hex, to_batch, window_hashes
from .repeats import Units, repeated_parts, runs_of


def word_units(width: int = 35, gram: int = 12) -> Units:
    return Units(width, gram, bytes.split, b" ".join, lambda raw: bulk_word_hashes(raw, False))


def recurring_passages(bodies: list[bytes], stretches: list[list[bytes]], counts: list[int], width: int) -> set[bytes]:
    """Maximal runs of words all of whose windows occur at least twice in the stretches; windows of equal hash are compared by their bytes."""
    hashes, size = bulk_word_hashes(bodies, False)
    start = np.concatenate(([0], np.cumsum(size)))
    per = np.maximum(size - width + 1, 0)
    at = np.repeat(start[:-1], per) + np.arange(per.sum()) - np.repeat(np.cumsum(per) - per, per)
    h = window_hashes(hashes, width)[at]
    _, back = np.unique(h, return_inverse=True)
    often = np.bincount(back, weights=np.repeat(np.asarray(counts), per))[back] > 1
    held: dict[bytes, int] = {}
    found, lo = [], 0
    for body, words, n, times in zip(bodies, stretches, per.tolist(), counts, strict=True):
        places = np.flatnonzero(often[lo : lo + n])
        lo += n
        if len(places):
            ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
            starts = np.concatenate(([0], ends[:-1] + 1))
            windows = [body[a:b] for a, b in zip(starts[places].tolist(), ends[places + width - 1].tolist(), strict=True)]
            for w in windows:
                held[w] = held.get(w, 0) + times
            found.append((words, places, windows))
    out = set()
    for words, places, windows in found:
        places = places[np.fromiter((held[w] > 1 for w in windows), bool, len(windows))]
        if len(places):
            cut = np.flatnonzero(np.diff(places) > 1) + 1
            for run in np.split(places, cut):
                out.add(b" ".join(words[run[0] : run[-1] + width]))
    return out


def locate(items: list[tuple[int, int, bytes, int]], width: int) -> list[list[tuple[int, int]]]:
    """Word ranges of every recurring passage in every stretch."""
    stretches = [body.split() for _, _, body, _ in items]
    shard = ahocorasick.Automaton()
    for p in recurring_passages([body for _, _, body, _ in items], stretches, [n for *_, n in items], width):
        key = f" {p.decode('latin-1')} "
        shard.add_word(key, (len(key), key.count(" ") - 1))
    if not len(shard):
        return [[] for _ in items]
    shard.make_automaton()
    out = []
    for words, (_, _, body, _) in zip(stretches, items, strict=True):
        hits = list(shard.iter(f" {body.decode('latin-1')} "))
        if hits:
            starts = np.concatenate(([0], np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)))
            ends = np.searchsorted(starts, np.array([e for e, _ in hits]))
            out.append([(int(b) - n, int(b)) for b, (_, (_, n)) in zip(ends, hits, strict=True)])
        else:
            out.append([])
    return out


def remove_repeated_phrases(docs: DataFrame, width: int = 35, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_words, removed: word runs, kept: the kept words joined by a space) of every document."""
    parts = repeated_parts(docs, word_units(width, min(12, width)), lambda items: locate(items, width), id_col, text_col)
    return _kept(parts, False)


def phrase_digest(docs: DataFrame, width: int = 35) -> DataFrame:
    """op4: doc_id, n_words, n_removed, kept_sha256."""
    return _kept(repeated_parts(docs, word_units(width), lambda items: locate(items, width)), True)


def _kept(parts: DataFrame, digest: bool) -> DataFrame:
    from pyspark.sql.pandas.types import to_arrow_type

    kind = parts.schema["doc_id"].dataType
    run_type = pa.list_(pa.struct([("a", pa.int32()), ("b", pa.int32())]))
    tail = [("n_removed", pa.int64()), ("kept_sha256", pa.string())] if digest else [("removed", run_type), ("kept", pa.string())]
    schema = pa.schema([("doc_id", to_arrow_type(kind)), ("n_words", pa.int64()), *tail])

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            rows = []
            for i, text, found in zip(batch.column("doc_id").to_pylist(), column_bytes(batch), batch.column("parts").to_pylist(), strict=True):
                words, gone, kept, at = text.split(), runs_of(found), [], 0
                for a, b in gone:
                    kept += words[at:a]
                    at = b
                body = b" ".join(kept + words[at:])
                rows.append((i, len(words), sum(b - a for a, b in gone), sha256_hex(body)) if digest else (i, len(words), [{"a": a, "b": b} for a, b in gone], body.decode()))
            yield to_batch(rows, schema)

    return parts.mapInArrow(run, f"doc_id {kind.simpleString()}, n_words long, " + ("n_removed long, kept_sha256 string" if digest else "removed array<struct<a:int,b:int>>, kept string"))
