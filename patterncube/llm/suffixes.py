"""Removal of repeated byte strings with the interval tree of common prefixes.

The suffixes that start at the anchors of a batch (see ``repeats``) are sorted;
neighbours' common prefixes give an enhanced suffix array. One stack scan walks
its tree of common-prefix intervals from the deepest up. Each interval keeps its
members in order of their left contexts; where two intervals meet in their parent,
the smaller one's members are put among the larger one's, and only neighbours are
compared. Members whose left extension is longer than in any deeper interval form
new maximal repeats there, with every one of their occurrences. A stretch that
occurs more than once is an interval of its own.

A null text has no bytes. Texts shorter than ``width`` bytes, and empty tables,
have no repeated part. Offsets are bytes of UTF-8 and may cut a character, as the
kept bytes are a byte string.
"""

from __future__ import annotations

import bisect
import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import column_bytes, mix, sha256_hex, to_batch
from .repeats import Units, repeated_parts, runs_of

_BYTE = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))


def byte_units(width: int = 200, gram: int = 32) -> Units:
    return Units(width, gram, lambda t: t, lambda t: t, lambda raw: (_BYTE[np.frombuffer(b"".join(raw), np.uint8)], np.fromiter(map(len, raw), np.int64, len(raw))))


def common_prefix(a: bytes, b: bytes) -> int:
    """Length of the longest common prefix."""
    n = min(len(a), len(b))
    if a[:n] == b[:n]:
        return n
    lo, hi = 0, n  # a[:lo] agrees, a[:hi] does not
    while hi - lo > 1:
        mid = (lo + hi) // 2
        if a[lo:mid] == b[lo:mid]:
            lo = mid
        else:
            hi = mid
    return lo


class Interval:
    """A common-prefix interval: its depth, its members by rank of their left context, and how far left those reach that reach further than below."""

    __slots__ = ("depth", "members", "fresh")

    def __init__(self, depth: int, members: list[int]):
        self.depth, self.members, self.fresh = depth, members, {}


class SuffixTree:
    """The interval tree of the suffixes of items (anchor, offset of the anchor, body, occurrences) from their anchors on."""

    def __init__(self, items: list[tuple[int, int, bytes, int]], least: int):
        self.items, self.least = items, least
        lefts = [body[:off][::-1] for _, off, body, _ in items]
        self.by_left = sorted(range(len(items)), key=lefts.__getitem__)  # item of each rank
        self.left = [lefts[k] for k in self.by_left]
        rank = [0] * len(items)
        for r, k in enumerate(self.by_left):
            rank[k] = r
        right = [body[off:] for _, off, body, _ in items]
        order = sorted(range(len(items)), key=right.__getitem__)
        self.leaves = [rank[k] for k in order]
        self.lcp = [0] + [common_prefix(right[a], right[b]) for a, b in itertools.pairwise(order)]
        #: Left extension already reached by each member in deeper intervals.
        self.best = [len(self.left[r]) if items[k][3] > 1 else -1 for r, k in enumerate(self.by_left)]

    def _meet(self, into: Interval, members: list[int]) -> None:
        """Put members among those of an interval, the fewer among the more, and note who reaches further left."""
        few, many = sorted((members, into.members), key=len)
        best, left = self.best, self.left
        for r in few:
            at = bisect.bisect_left(many, r)
            for other in many[max(0, at - 1) : at + 1]:
                reach = common_prefix(left[r], left[other])
                for x in (r, other):
                    if reach > best[x]:
                        best[x] = into.fresh[x] = reach
            many.insert(at, r)
        into.members = many

    def intervals(self) -> Iterator[Interval]:
        """Every interval of depth >= least in which someone reaches further left than below; deeper ones first within their parents."""
        stack = [Interval(0, [])]
        for k in range(1, len(self.leaves) + 1):
            depth = self.lcp[k] if k < len(self.leaves) else 0
            done = [self.leaves[k - 1]]
            while stack[-1].depth > depth:
                top = stack.pop()
                self._meet(top, done)
                if top.fresh:
                    yield top
                done = top.members
            if depth < self.least:
                continue
            if stack[-1].depth == depth:
                self._meet(stack[-1], done)
            else:
                stack.append(Interval(depth, done))


def maximal_repeats(items: list[tuple[int, int, bytes, int]], width: int, gram: int) -> Iterator[tuple[int, int, list[int]]]:
    """(bytes left of the anchor, bytes from it on, members) of each maximal repeat of at least ``width`` bytes.

    ``items`` are (anchor, offset of the anchor, body, occurrences); members index them
    and are all that hold the repeat.
    """
    for k, (_, off, body, n) in enumerate(items):
        if n > 1 and len(body) >= width:
            yield off, len(body) - off, [k]
    tree = SuffixTree(items, gram)
    for node in tree.intervals():
        seen = set()
        for r, reach in node.fresh.items():
            if reach + node.depth < width:
                continue
            lo = hi = bisect.bisect_left(node.members, r)
            while lo and common_prefix(tree.left[node.members[lo - 1]], tree.left[r]) >= reach:
                lo -= 1
            while hi + 1 < len(node.members) and common_prefix(tree.left[node.members[hi + 1]], tree.left[r]) >= reach:
                hi += 1
            if (lo, hi) not in seen:
                seen.add((lo, hi))
                yield reach, node.depth, [tree.by_left[m] for m in node.members[lo : hi + 1]]


def repeated_ranges(items: list[tuple[int, int, bytes, int]], width: int, gram: int) -> list[list[tuple[int, int]]]:
    """The byte ranges of each stretch that lie in a maximal repeat: of each repeat only its new members, as the others lie in a longer one."""
    out: list[list[tuple[int, int]]] = [[(0, len(body))] if n > 1 and len(body) >= width else [] for _, _, body, n in items]
    tree = SuffixTree(items, gram)
    for node in tree.intervals():
        for r, reach in node.fresh.items():
            if reach + node.depth >= width:
                k = tree.by_left[r]
                out[k].append((items[k][1] - reach, items[k][1] + node.depth))
    return [[(r[0], r[1]) for r in _merged(x)] if x else x for x in out]


def _merged(x: list[tuple[int, int]]) -> list[list[int]]:
    out: list[list[int]] = []
    for a, b in sorted(x):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return out


def remove_repeated_strings(docs: DataFrame, width: int = 200, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_bytes, removed: byte runs, kept: the remaining bytes) of every document."""
    gram = min(32, width)
    return _kept(repeated_parts(docs, byte_units(width, gram), lambda items: repeated_ranges(items, width, gram), id_col, text_col), False)


def string_digest(docs: DataFrame, width: int = 200) -> DataFrame:
    """op7: doc_id, n_bytes, n_removed, n_spans, kept_sha256."""
    return _kept(repeated_parts(docs, byte_units(width), lambda items: repeated_ranges(items, width, 32)), True)


def _kept(parts: DataFrame, digest: bool) -> DataFrame:
    from pyspark.sql.pandas.types import to_arrow_type

    kind = parts.schema["doc_id"].dataType
    run_type = pa.list_(pa.struct([("a", pa.int32()), ("b", pa.int32())]))
    tail = [("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string())] if digest else [("removed", run_type), ("kept", pa.binary())]
    schema = pa.schema([("doc_id", to_arrow_type(kind)), ("n_bytes", pa.int64()), *tail])

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            rows = []
            for i, text, found in zip(batch.column("doc_id").to_pylist(), column_bytes(batch), batch.column("parts").to_pylist(), strict=True):
                gone, kept, at = runs_of(found), [], 0
                for a, b in gone:
                    kept.append(text[at:a])
                    at = b
                body = b"".join([*kept, text[at:]])
                rows.append((i, len(text), sum(b - a for a, b in gone), len(gone), sha256_hex(body)) if digest else (i, len(text), [{"a": a, "b": b} for a, b in gone], body))
            yield to_batch(rows, schema)

    return parts.mapInArrow(run, f"doc_id {kind.simpleString()}, n_bytes long, " + ("n_removed long, n_spans long, kept_sha256 string" if digest else "removed array<struct<a:int,b:int>>, kept binary"))
