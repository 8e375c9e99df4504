"""SentencePiece encoding and decoding with seeded merge dropout.

Encoding follows the agenda of a piece model of merge type: neighbouring symbols
whose join is a piece are merged, best score first, leftmost of equals. With
dropout the n-th candidate taken from the agenda is skipped if a keyed hash of
(seed, document, place of the segment, n) falls below the rate (in steps of
1/65536); one rule for segments of every length. A seed fixes every segmentation,
and each occurrence of a word has draws of its own.

A segmentation depends only on the segment and on which of its steps are skipped.
So a worker remembers segmentations by both, in one array of ids: most occurrences
of a short word have few skips or none, and are merged once. Segments of more than
``KEPT`` characters, and paths of more than ``LANES`` steps, are merged anew each
time, by the same rule.

Characters without a piece, and a literal word-boundary mark, are written as byte
pieces, so decoding returns every text exactly. A null text is empty and has no
token. With a rate of 0 the ids are those of the reference implementation (but
for texts that hold the mark itself). No tokenizer is trained here; the model
file's path is a parameter, read once on the driver.
"""

from __future__ import annotations

import heapq
import itertools
import os
import re
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql.pandas.types import to_arrow_type

from .common import extended, kept, mix, sha256_hex, small_batches, texts, tidy, to_batch

MARK = "▁"
_FAR = (1 << 31) - 1
_NONE = -1  # no symbol
_ALL = 0xFFFFFFFFFFFFFFFF
_C1, _C2 = 0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93
KEPT = 64  # characters of the longest segment that is remembered, and merged side by side with others
LANES = 16  # steps whose skips are known as one mask; 16 bits of a hash decide a step
_OVER = 255  # steps of a path that is longer than the mask
WIDTHS = (6, 8, 10, 12, 16, 24, 32, KEPT)
_SEGMENT = re.compile(f"{MARK}*[^{MARK}]+|{MARK}+")
REMEMBERED = 500_000  # segmentations that a worker remembers, of some dozen bytes each beside their keys

#: Whether step n of the rows named is a skip.
Skip = Callable[[np.ndarray, int], np.ndarray]


def default_model() -> str:
    return os.environ.get("PIECE_MODEL", "/opt/tokenizers/piece_bpe_32k.model")


class Joins:
    """Ranks of the pieces that two symbols join to: each pair lies at one of two places of a table, so a lookup reads both."""

    def __init__(self, pairs: list[tuple[int, int, int]]):
        self.bits = max(10, (4 * len(pairs)).bit_length())
        keys = np.array([(left << 32) | right for left, right, _ in pairs], dtype=np.int64)
        ranks = np.array([r for *_, r in pairs], dtype=np.int32)
        places = np.stack([self._place(keys, side) for side in (0, 1)], axis=1).tolist()
        held: dict[int, int] = {}
        for i in range(len(pairs)):
            side = 0
            while i is not None:  # put at one place; who was there goes to its other one
                at = places[i][side]
                i, held[at] = held.get(at), i
                side = int(i is not None and places[i][0] == at)
        self.key = np.full(2 << self.bits, -1, dtype=np.int64)
        self.rank = np.full(2 << self.bits, _FAR, dtype=np.int32)
        at, of = np.array(list(held), dtype=np.int64), np.array(list(held.values()), dtype=np.int64)
        self.key[at], self.rank[at] = keys[of], ranks[of]

    def _place(self, keys: np.ndarray, side: int) -> np.ndarray:
        h = keys.astype(np.uint64) * np.uint64((_C1, _C2)[side])
        h ^= h >> np.uint64(32)
        h *= np.uint64((_C2, _C1)[side])
        return (h >> np.uint64(64 - self.bits)).astype(np.int64) + (side << self.bits)

    def __call__(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of each pair, FAR where it is no piece (a negative symbol joins with nothing)."""
        keys = (left.astype(np.int64) << 32) | right
        keys[(left < 0) | (right < 0)] = -2
        one, two = self._place(keys, 0), self._place(keys, 1)
        return np.where(self.key[one] == keys, self.rank[one], np.where(self.key[two] == keys, self.rank[two], _FAR))


class Numbers(dict):
    """Entries of segments; one asked for the first time gets the next number and is noted as new."""

    def __init__(self):
        self.next, self.new = 0, []

    def __missing__(self, seg: str) -> int:
        if len(seg) > KEPT:
            return -1
        out = self[seg] = self.next + len(self.new)
        self.new.append(seg)
        return out


class Pieces:
    """The pieces of a model, and coding with them."""

    def __init__(self, model: bytes, rate: float = 0.1, seed: int = 1):
        import sentencepiece

        if not 0 <= rate <= 1:
            raise ValueError("the rate lies between 0 and 1")
        sp = self.plain = sentencepiece.SentencePieceProcessor(model_proto=model)
        self.rate, self.seed = max(round(rate * 65536), int(rate > 0)), seed
        self.ids: dict[str, int] = {}
        self.raw: list[bytes] = []
        self.bytes = [0] * 256
        score = []
        for k in range(sp.get_piece_size()):
            piece = sp.id_to_piece(k)
            if sp.is_byte(k):
                self.bytes[int(piece[3:5], 16)] = k
                self.raw.append(bytes([int(piece[3:5], 16)]))
            elif sp.is_control(k) or sp.is_unknown(k):
                self.raw.append(b"")
            else:
                self.ids[piece] = k
                score.append((-sp.get_score(k), k, piece))
                self.raw.append(piece.replace(MARK, " ").encode())
        self.is_byte = np.zeros(len(self.raw), dtype=bool)
        self.is_byte[self.bytes] = True
        self.rank = {piece: r for r, (_, _, piece) in enumerate(sorted(score))}
        self.rank_ids = np.array([k for _, k, _ in sorted(score)], dtype=np.int32)
        self.joins = Joins([(self.ids[p[:k]], self.ids[p[k:]], r) for p, r in self.rank.items() for k in range(1, len(p)) if p[:k] in self.ids and p[k:] in self.ids])
        self.symbol = np.full(0x110000, _FAR, dtype=np.int32)  # FAR: not looked up yet
        self.spelled: list[tuple[int, ...]] = [(), ()]  # 0 and -1 name no character
        self._forget()

    def _forget(self) -> None:
        self.index = Numbers()  # a segment's entry without skips
        self.varied: dict[int, int] = {}  # the entry of (segment's entry, mask of the skips met)
        self.n = self.used = 0
        self.start, self.size, self.steps = np.zeros(1 << 16, np.int64), np.zeros(1 << 16, np.int32), np.zeros(1 << 16, np.uint8)
        self.store = np.zeros(1 << 18, np.int32)

    def _add(self, flat: np.ndarray, size: np.ndarray, steps: np.ndarray) -> range:
        """New entries: their ids one after the other, the ids and the steps of each."""
        n, used = self.n + len(size), self.used + len(flat)
        if n > len(self.start):
            for name in ("start", "size", "steps"):
                a = getattr(self, name)
                setattr(self, name, np.concatenate((a, np.zeros(max(len(a), n - len(a)), a.dtype))))
        if used > len(self.store):
            self.store = np.concatenate((self.store, np.zeros(max(len(self.store), used - len(self.store)), np.int32)))
        self.start[self.n : n] = self.used + np.cumsum(size) - size
        self.size[self.n : n], self.steps[self.n : n] = size, steps
        self.store[self.used : used] = flat
        out = range(self.n, n)
        self.n, self.used = n, used
        return out

    def encode(self, text: str, key: int = 0) -> list[int]:
        """Ids of a text; ``key`` tells documents apart when skips are drawn."""
        return self.encode_batch([text], [key])[0].tolist()

    def encode_batch(self, texts: list[str], keys: list[int]) -> list[np.ndarray]:
        """Ids of each text (int32). Segments not remembered yet are merged together, in bulk."""
        if self.n >= REMEMBERED:
            self._forget()
        segs: list[str] = []
        cuts, holds = np.zeros(len(texts), dtype=np.int64), {}
        for k, text in enumerate(texts):
            if MARK in text:  # a private character that neither the text nor the pieces hold stands for the mark
                holds[k] = next(c for c in map(chr, range(0xE000, 0x110000)) if c not in text and c not in self.ids)
                text = text.replace(MARK, holds[k])
            cut = _SEGMENT.findall(MARK + text.replace(" ", MARK)) if text else []
            cuts[k] = len(cut)
            segs += cut
        entry = self._known(segs)
        far = self._vary(segs, entry, base := self._occurrences(keys, cuts)) if self.rate else entry < 0
        kept = self.n, self.used
        at = np.flatnonzero(far)
        if len(at):  # merged for this place only
            entry[at] = self._anew([segs[i] for i in at.tolist()], base[at] if self.rate else None)
        size = self.size[entry].astype(np.int64)
        ends = np.cumsum(size)
        flat = self.store[np.repeat(self.start[entry] - (ends - size), size) + np.arange(size.sum())]
        self.n, self.used = kept
        bounds = np.concatenate(([0], ends))[np.concatenate(([0], np.cumsum(cuts)))].tolist()
        out = [flat[a:b] for a, b in itertools.pairwise(bounds)]
        for k, hold in holds.items():
            out[k] = self._unheld(out[k], hold)
        return out

    def _known(self, segs: list[str]) -> np.ndarray:
        """The entry of each segment without skips; -1 for one that is too long to be remembered."""
        self.index.next = self.n
        out = np.fromiter(map(self.index.__getitem__, segs), np.int64, len(segs))
        if self.index.new:
            self._plain(self.index.new)
            self.index.new = []
        return out

    def _plain(self, segs: list[str]) -> range:
        """Entries of segments merged without skips, by the library; its steps are the merges made."""
        ids = [[self.ids[s]] if s == MARK else x for s, x in zip(segs, self.plain.encode([s[1:].replace(MARK, " ") for s in segs]), strict=True)]
        size = np.fromiter(map(len, ids), np.int64, len(ids))
        flat = np.fromiter(itertools.chain.from_iterable(ids), np.int32, int(size.sum()))
        steps = np.fromiter(map(len, segs), np.int64, len(segs)) - size
        odd = np.unique(np.repeat(np.arange(len(segs)), size)[self.is_byte[flat]])
        if len(odd):
            steps[odd] += [sum(len(c.encode()) - 1 for c in segs[k] if c not in self.ids) for k in odd.tolist()]
        return self._add(flat, size, np.where(steps > LANES, _OVER, steps))

    def _occurrences(self, keys: list[int], sizes: np.ndarray) -> np.ndarray:
        """A hash of (seed, document, place) for each segment of each text."""
        place = np.arange(1, sizes.sum() + 1) - np.repeat(np.cumsum(sizes) - sizes, sizes)
        doc = mix(np.array([(k ^ (self.seed * _C2)) & _ALL for k in keys], dtype=np.uint64))
        return mix(np.repeat(doc, sizes) + place.astype(np.uint64) * np.uint64(_C1))

    def skips(self, base: np.ndarray, step: int) -> np.ndarray:
        """Whether the step of each occurrence skips its candidate: 16 bits of a hash of both, against the rate."""
        word = mix(base + np.uint64((step // 4 + 1) * _C1 & _ALL))
        return (word >> np.uint64(step % 4 * 16) & np.uint64(0xFFFF)) < np.uint64(self.rate)

    def masks(self, base: np.ndarray) -> np.ndarray:
        """The skips of the first steps of each occurrence, a bit each."""
        words = np.stack([mix(base + np.uint64((q + 1) * _C1 & _ALL)) for q in range(LANES // 4)], axis=1)
        hit = words.astype("<u8").view("<u2").astype(np.uint32) < np.uint32(self.rate)
        return np.packbits(hit, axis=1, bitorder="little").view("<u2")[:, 0].astype(np.int64)

    def _vary(self, segs: list[str], entry: np.ndarray, base: np.ndarray) -> np.ndarray:
        """Set the entries of occurrences that skip a candidate; True for those that must be merged anew.

        A mask is cut to the steps of the path known so far. A path with these skips
        that is no longer has used them all; a longer one may meet more.
        """
        steps = np.where(entry >= 0, self.steps[entry], _OVER).astype(np.int64)
        far = steps == _OVER
        mask, plain = self.masks(base), entry.copy()
        met = mask & ((1 << np.where(far, 0, steps)) - 1)
        todo = np.flatnonzero(met)
        met, varied = met[todo], self.varied
        while len(todo):
            names = ((plain[todo] << LANES) | met).tolist()
            got = list(map(varied.get, names))
            if None in got:
                new = {name: i for name, i, e in zip(names, todo.tolist(), got, strict=True) if e is None}
                marks = np.fromiter(new, np.int64, len(new)) & ((1 << LANES) - 1)
                varied.update(zip(new, self._add(*self._merged([segs[i] for i in new.values()], lambda rows, step: (marks[rows] >> step & 1).astype(bool))), strict=True))
                got = list(map(varied.get, names))
            entry[todo] = got
            now = self.steps[entry[todo]].astype(np.int64)
            far[todo[now == _OVER]] = True
            more = mask[todo] & ((1 << np.where(now == _OVER, 0, now)) - 1)
            go = (now != _OVER) & (more != met) & (now > steps[todo])
            steps[todo] = now
            todo, met = todo[go], more[go]
        return far

    def _anew(self, segs: list[str], base: np.ndarray | None) -> range:
        """Entries of segments merged for one occurrence each, with the skips of its hash (None: no skips)."""
        size = np.fromiter(map(len, segs), np.int64, len(segs))
        if base is None:
            return self._plain(segs)
        out: list = [None] * len(segs)
        near = np.flatnonzero(size <= KEPT)
        if len(near):
            own = base[near]
            flat, n, _ = self._merged([segs[i] for i in near.tolist()], lambda rows, step: self.skips(own[rows], step))
            for i, part in zip(near.tolist(), np.split(flat, np.cumsum(n)[:-1]), strict=True):
                out[i] = part
        for i in np.flatnonzero(size > KEPT).tolist():
            out[i] = np.array(self._ids(self._merged_long(list(segs[i]), base[i : i + 1])), dtype=np.int32)
        return self._add(np.concatenate(out), np.fromiter(map(len, out), np.int64, len(out)), np.full(len(out), _OVER))

    def _merged(self, segs: list[str], skip: Skip, chunk: int = 20_000) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(ids of all segments, ids of each, steps of each, OVER beyond the mask) of segments of at most KEPT characters."""
        length = np.fromiter(map(len, segs), np.int64, len(segs))
        order, flats, sizes, steps = [], [], [], []
        low = 0
        for width in WIDTHS:
            at = np.flatnonzero((length > low) & (length <= width))
            low = width
            for k in range(0, len(at), chunk):
                some = at[k : k + chunk]
                flat, size, taken = self._side_by_side([segs[i] for i in some.tolist()], length[some], width, lambda rows, step, some=some: skip(some[rows], step))
                order.append(some), flats.append(flat), sizes.append(size), steps.append(taken)
        if not order:
            none = np.empty(0, dtype=np.int64)
            return none, none, none
        back = np.argsort(np.concatenate(order))
        size = np.concatenate(sizes)
        start, own = (np.cumsum(size) - size)[back], size[back]
        flat = np.concatenate(flats)[np.repeat(start - (np.cumsum(own) - own), own) + np.arange(own.sum())]
        return flat, own, np.concatenate(steps)[back]

    def _side_by_side(self, some: list[str], length: np.ndarray, width: int, skip: Skip) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The same for segments of at most ``width`` characters: a column each, a step merges or skips one candidate of each.

        Symbols are linked by their places; ``key`` holds the rank and the place of the
        candidate that starts at a place, so the smallest key of a column is next.
        """
        m = n = len(some)
        points = np.frombuffer("".join([seg.ljust(width, "\0") for seg in some]).encode("utf-32-le"), np.uint32).reshape(n, width)
        sym = np.ascontiguousarray(self._symbols(points).T)
        place = np.arange(width, dtype=np.int32)[:, None]
        sym[place >= length] = _NONE
        key = np.full((width, n), _FAR, dtype=np.int32)
        for c in range(width - 1):
            key[c] = self._key(sym[c], sym[c + 1], c)
        after, before = np.repeat(place + 1, n, axis=1), np.repeat(place - 1, n, axis=1)
        live, done, steps = np.arange(n), np.empty_like(sym), np.zeros(n, dtype=np.int64)
        for step in itertools.count():
            best = key.min(axis=0)
            r = np.flatnonzero(best < _FAR)
            steps[live[r]] = step + 1
            if 2 * len(r) < m or not len(r):
                done[:, live] = sym
                sym, key, after, before = (a.take(r, axis=1) for a in (sym, key, after, before))
                live, best = live[r], best[r]
                m, r = len(r), np.arange(len(r))
                if not m:
                    break
            best = best[r]
            k = (best & (KEPT - 1)).astype(np.int64)
            drop = skip(live[r], step)
            key.ravel()[k[drop] * m + r[drop]] = _FAR
            take = ~drop
            r, k, new = r[take], k[take], self.rank_ids[best[take] // KEPT]
            j = after.ravel()[k * m + r].astype(np.int64)
            far = after.ravel()[j * m + r].astype(np.int64)
            sym.ravel()[j * m + r] = _NONE
            key.ravel()[j * m + r] = _FAR
            sym.ravel()[k * m + r] = new
            after.ravel()[k * m + r] = far
            has = far < width
            before.ravel()[far[has] * m + r[has]] = k[has]
            right = np.where(has, sym.ravel()[np.where(has, far, 0) * m + r], _NONE)
            key.ravel()[k * m + r] = self._key(new, right, k)
            b = before.ravel()[k * m + r].astype(np.int64)
            has = b >= 0
            b, r, new = b[has], r[has], new[has]
            key.ravel()[b * m + r] = self._key(sym.ravel()[b * m + r], new, b)
        flat, size = self._spelled(np.ascontiguousarray(done.T))
        return flat, size, np.where(steps > LANES, _OVER, steps)

    def _key(self, left: np.ndarray, right: np.ndarray, place: np.ndarray | int) -> np.ndarray:
        rank = self.joins(left, right)
        return np.where(rank < _FAR, rank * KEPT + place, _FAR)

    def _spelled(self, done: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all rows, ids of each) of rows of symbols; characters without a piece as bytes."""
        held = done != _NONE
        size = held.sum(axis=1)
        flat = done[held]
        odd = np.flatnonzero(flat < 0)
        if len(odd):
            many = np.ones(len(flat), dtype=np.int64)
            many[odd] = [len(self.spelled[-y]) for y in flat[odd].tolist()]
            size = np.bincount(np.repeat(np.arange(len(done)), size), many, len(done)).astype(np.int64)
            start, wide = np.cumsum(many) - many, np.repeat(flat, many)
            for i, y in zip(start[odd].tolist(), flat[odd].tolist(), strict=True):
                wide[i : i + len(self.spelled[-y])] = self.spelled[-y]
            flat = wide
        return flat, size

    def _symbols(self, points: np.ndarray) -> np.ndarray:
        """The symbol of each character: its piece, or a negative number for one that is spelled in bytes."""
        out = self.symbol[points]
        for x in np.unique(points[out == _FAR]).tolist():
            k = self.ids.get(chr(x))
            if k is None:
                k = -len(self.spelled)
                self.spelled.append(tuple(self.bytes[b] for b in chr(x).encode()))
            self.symbol[x] = k
        return self.symbol[points] if (out == _FAR).any() else out

    def _ids(self, parts: list[str]) -> tuple[int, ...]:
        out: list[int] = []
        for p in parts:
            k = self.ids.get(p)
            if k is None:
                out += [self.bytes[b] for b in p.encode()]
            else:
                out.append(k)
        return tuple(out)

    def _unheld(self, coded: np.ndarray, hold: str) -> np.ndarray:
        """Byte pieces of a held mark become those of the mark itself."""
        ids = coded.tolist()
        held, mark = [self.bytes[b] for b in hold.encode()], [self.bytes[b] for b in MARK.encode()]
        out, k = [], 0
        while k < len(ids):
            if ids[k : k + len(held)] == held:
                out += mark
                k += len(held)
            else:
                out.append(ids[k])
                k += 1
        return np.array(out, dtype=np.int32)

    def _merged_long(self, parts: list[str], base: np.ndarray) -> list[str]:
        """The same for long segments, with a heap and links between symbols."""
        drop = itertools.chain.from_iterable(np.stack([self.skips(base, k + i) for i in range(256)]).ravel().tolist() for k in itertools.count(0, 256))
        n = len(parts)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        rank = self.rank.get
        heap = [(r, k, 1, 1) for k in range(n - 1) if (r := rank(parts[k] + parts[k + 1])) is not None]
        heapq.heapify(heap)
        while heap:
            r, k, size, next_size = heapq.heappop(heap)
            j = after[k] if parts[k] else n
            if len(parts[k]) != size or j >= n or len(parts[j]) != next_size or next(drop):
                continue
            parts[k] += parts[j]
            parts[j] = ""
            after[k] = after[j]
            if after[j] < n:
                before[after[j]] = k
            for a in (before[k], k):
                if a >= 0 and after[a] < n and (r := rank(parts[a] + parts[after[a]])) is not None:
                    heapq.heappush(heap, (r, a, len(parts[a]), len(parts[after[a]])))
        return [p for p in parts if p]

    def decode(self, ids: list[int] | np.ndarray) -> str:
        """The text of ids: pieces joined, without the boundary before the first word."""
        return b"".join(map(self.raw.__getitem__, ids.tolist() if isinstance(ids, np.ndarray) else ids))[1:].decode("utf-8", "replace")


def loaded(model: bytes, rate: float, seed: int) -> Pieces:
    """One instance per worker and setting, so that tasks share what is remembered, until another operator's task comes."""
    return kept(("pieces", xxhash.xxh3_64_intdigest(model), rate, seed), lambda: Pieces(model, rate, seed))


def encode_documents(docs: DataFrame, rate: float = 0.1, seed: int = 1, model_path: str | None = None, id_col: str = "doc_id", text_col: str = "text", keep_ids: bool = True) -> DataFrame:
    """doc_id, token_ids (or ids_sha256 of the ids as little-endian 32-bit numbers), n_tokens, n_bytes (byte pieces), lossless (decoded text is the text)."""
    spark = docs.sparkSession
    small_batches(spark)
    path = model_path or default_model()
    with open(path, "rb") as f:
        model = f.read()
    src = texts(docs, id_col, text_col)
    kind = src.schema["doc_id"].dataType
    ids_field = ("token_ids", pa.list_(pa.int32())) if keep_ids else ("ids_sha256", pa.string())
    schema = pa.schema([("doc_id", to_arrow_type(kind)), ids_field, ("n_tokens", pa.int64()), ("n_bytes", pa.int64()), ("lossless", pa.bool_())])

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = loaded(model, rate, seed)
        for batch in it:
            rows = []
            names, raw = batch.column("doc_id").to_pylist(), batch.column("text").to_pylist()
            coded = coder.encode_batch(raw, [xxhash.xxh3_64_intdigest(str(i).encode(), seed=seed) for i in names])
            for i, text, ids in zip(names, raw, coded, strict=True):
                rows.append((i, ids if keep_ids else sha256_hex(ids.astype("<i4").tobytes()), len(ids), int(coder.is_byte[ids].sum()), coder.decode(ids) == text))
            yield to_batch(rows, schema)

    return src.mapInArrow(tidy(run, keeps=True), f"doc_id {kind.simpleString()}, {'token_ids array<int>' if keep_ids else 'ids_sha256 string'}, n_tokens long, n_bytes long, lossless boolean")


def with_pieces(docs: DataFrame, rate: float = 0.1, seed: int = 1, model_path: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows with token_ids, n_tokens and lossless added (columns of these names are replaced)."""
    small_batches(docs.sparkSession)
    with open(model_path or default_model(), "rb") as f:
        model = f.read()

    def add(batch: pa.RecordBatch) -> list[pa.Array]:
        coder = loaded(model, rate, seed)
        raw = [t or "" for t in batch.column(text_col).to_pylist()]
        ids = coder.encode_batch(raw, [xxhash.xxh3_64_intdigest(str(i).encode(), seed=seed) for i in batch.column(id_col).to_pylist()])
        return [pa.array(ids, pa.list_(pa.int32())), pa.array([len(x) for x in ids], pa.int64()), pa.array([coder.decode(x) == t for x, t in zip(ids, raw, strict=True)])]

    return extended(docs, add, "token_ids array<int>, n_tokens long, lossless boolean", keeps=True)


def piece_report(docs: DataFrame) -> DataFrame:
    """op2: digest columns of the encoding with dropout."""
    return encode_documents(docs, keep_ids=False)
