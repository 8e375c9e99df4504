"""Document quality by attention over passages (multiple-instance learning).

A document is a bag of its passages, all of them. A passage is described by the
shares of its bytes, byte pairs, hashed byte triples and hashed words, and by how
well it compresses, and encoded by one hidden layer. Gated attention weighs the passages, the weighted encoding gives
the score. Encoder, attention and output learn together from document labels, by
Adam on the whole training bag set.

Learning uses at most ``sample`` labelled documents of at most ``most_passages``
passages together, those with the smallest hash of their id; scoring covers every
document. Labels, language, source and id are
never inputs. A null or empty text is a bag with one empty passage and has a score
too. Without any label every score is 0.5.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

from .common import _INVERSE, LOWER, ROLL, column_bytes, extended, mix, powers, small_batches, texts, tidy

PASSAGE = 512  # bytes
#: Passages that are described and scored at once: a worker's memory grows neither with the texts of a batch nor with the length of one.
BLOCK = 512
PAIRS, TRIPLES, WORDS = 64, 192, 128  # cells that byte pairs, triples of letters in lower case, and words are hashed to
#: Features are divided by their spread, but by no less than this, so that rare cells don't outweigh the common ones.
LEAST_SPREAD = 0.2
#: A class for each byte. Punctuation and white space stand alone, letters and digits share classes.
_ALONE = [b for b in range(128) if not chr(b).isalnum() and (b >= 32 or b in (9, 10, 13))]
_CLASS = np.full(256, 4, dtype=np.int64)
_CLASS[128:] = 3
_CLASS[ord("a") : ord("z") + 1] = 0
_CLASS[ord("A") : ord("Z") + 1] = 1
_CLASS[ord("0") : ord("9") + 1] = 2
for _k, _b in enumerate(_ALONE):
    _CLASS[_b] = 5 + _k
CLASSES = 5 + len(_ALONE)
WIDTH = CLASSES + PAIRS + TRIPLES + WORDS + 3
_LETTER = np.frombuffer(bytes(range(256)).translate(LOWER), np.uint8).astype(np.int64)
_GAP = np.array([b in (32, 9, 10, 11, 12, 13) for b in range(256)])


#: A part of a text: which text, its first byte (a passage's first) and the byte behind its last.
Part = tuple[int, int, int]


def _blocks(raw: list[bytes]) -> Iterator[list[Part]]:
    """All texts in parts, those of a block together: BLOCK passages at most."""
    block, room = [], BLOCK
    for k, text in enumerate(raw):
        for lo in range(0, max(1, len(text)), BLOCK * PASSAGE):
            hi = min(len(text), lo + BLOCK * PASSAGE)
            n = max(1, -(-(hi - lo) // PASSAGE))
            if n > room:
                yield block
                block, room = [], BLOCK
            block.append((k, lo, hi))
            room -= n
    if block:
        yield block


def _rest(text: bytes, at: int) -> int:
    """What the bytes that a word has from a place on add to its sum, over the power of that place."""
    out, done = 0, 0
    while True:
        low = np.frombuffer(text[at + done : at + done + BLOCK * PASSAGE].translate(LOWER), np.uint8)
        n = int(np.argmax(gap)) if (gap := _GAP[low]).any() else len(low)
        out += int((mix(low[:n].astype(np.uint64) + np.uint64(1)) * powers(_INVERSE, max(1, n))[:n]).sum(dtype=np.uint64)) * pow(_INVERSE, done, 1 << 64)
        if n < len(low) or not n:
            return out
        done += n


def _words(low: np.ndarray, raw: list[bytes], parts: list[Part], own: np.ndarray, total: int) -> np.ndarray:
    """How often each passage of the parts holds words of each cell; a word counts where it begins, all of it."""
    if not len(low):
        return np.zeros((total, WORDS), dtype=np.float32)
    size = np.array([hi - lo for _, lo, hi in parts])
    ends = np.cumsum(size)
    first = np.zeros(len(low), dtype=bool)
    first[(ends - size)[size > 0]] = True
    gap = _GAP[low]
    start = np.flatnonzero(~gap & (first | np.concatenate(([True], gap[:-1]))))
    end = np.flatnonzero(~gap & (np.concatenate((gap[1:], [True])) | np.concatenate((first[1:], [True])))) + 1
    sums = np.concatenate(([np.uint64(0)], np.cumsum(mix(low.astype(np.uint64) + np.uint64(1)) * powers(_INVERSE, len(low)))))
    h, begun = sums[end] - sums[start], np.zeros(len(start), dtype=bool)
    for (k, lo, hi), stop in zip(parts, ends.tolist(), strict=True):
        at = stop - (hi - lo)
        if lo and not gap[at] and not _GAP[raw[k][lo - 1]]:
            begun[np.searchsorted(start, at)] = True  # in an earlier part
        if hi < len(raw[k]) and not gap[stop - 1] and not begun[i := int(np.searchsorted(end, stop))]:
            h[i : i + 1] += np.uint64(_rest(raw[k], hi) * pow(_INVERSE, stop, 1 << 64) & 0xFFFFFFFFFFFFFFFF)
    start, h = start[~begun], h[~begun]
    h = mix(h * powers(ROLL, len(low))[start])
    cell = (h % np.uint64(WORDS)).astype(np.int64)
    return np.bincount(own[start] * WORDS + cell, minlength=total * WORDS).reshape(total, WORDS).astype(np.float32)


def passages(raw: list[bytes], kind: type = np.float32) -> tuple[np.ndarray, np.ndarray]:
    """(features of all passages, passages of each text)."""
    x = [_features(raw, parts)[0].astype(kind, copy=False) for parts in _blocks(raw)]
    return np.concatenate(x or [np.zeros((0, WIDTH), kind)]), np.array([max(1, -(-len(t) // PASSAGE)) for t in raw], dtype=np.int64)


def _features(raw: list[bytes], parts: list[Part]) -> tuple[np.ndarray, np.ndarray]:
    """(features of the passages of the parts, passages of each part)."""
    cut = [raw[k][lo:hi] for k, lo, hi in parts]
    size = np.fromiter(map(len, cut), np.int64, len(cut))
    many = np.maximum(1, -(-size // PASSAGE))
    total = int(many.sum())
    b = np.frombuffer(b"".join(cut), np.uint8)
    own = np.repeat(np.cumsum(many) - many, size) + (np.arange(len(b)) - np.repeat(np.cumsum(size) - size, size)) // PASSAGE
    kind = _CLASS[b]
    one = np.bincount(own * CLASSES + kind, minlength=total * CLASSES).reshape(total, CLASSES).astype(np.float32)
    pair = (kind[:-1] * 31 + kind[1:] * 7 + b[1:]) % PAIRS if len(b) else kind
    same = own[:-1] == own[1:]
    two = np.bincount(own[1:][same] * PAIRS + pair[same], minlength=total * PAIRS).reshape(total, PAIRS).astype(np.float32)
    low = _LETTER[b]
    triple = ((low[:-2] * 961 + low[1:-1] * 31 + low[2:]) * 2654435761 >> 12) % TRIPLES if len(b) > 2 else low[:0]
    same = own[:-2] == own[2:]
    three = np.bincount(own[2:][same] * TRIPLES + triple[same], minlength=total * TRIPLES).reshape(total, TRIPLES).astype(np.float32)
    named = _words(low.astype(np.uint8), raw, parts, own, total)
    length = one.sum(axis=1, keepdims=True)
    packed = np.array([len(zlib.compress(t[k : k + PASSAGE], 1)) for t in cut for k in range(0, max(1, len(t)), PASSAGE)], dtype=np.float32)[:, None]
    share = np.maximum(length, 1)
    spaces = one[:, [int(_CLASS[32])]]
    x = np.concatenate((np.sqrt(one / share), np.sqrt(two / share), np.sqrt(three / share), np.sqrt(named / np.maximum(named.sum(axis=1, keepdims=True), 1)), packed / (share + 8), length / PASSAGE, np.log1p(length / (spaces + 1))), axis=1)
    return x, many


@dataclass
class Attention:
    """Weights of encoder (mean, scale, w, b), gated attention (v, u, g) and output (c, d)."""

    mean: np.ndarray
    scale: np.ndarray
    p: dict[str, np.ndarray]

    def scores(self, raw: list[bytes]) -> np.ndarray:
        """The score of each text by all its passages, a block at a time.

        Each part of a text gives its passages' encoding weighed against the largest
        weight of the part; the parts of a text are then weighed against each other.
        """
        if not raw:
            return np.empty(0)
        text, top, mass, mean = [], [], [], []
        for parts in _blocks(raw):
            x, many = _features(raw, parts)
            at = np.cumsum(many) - many
            h, _, _, e = _encoded(self.p, (x - self.mean) / self.scale)
            most = np.maximum.reduceat(e, at)
            a = np.exp(e - np.repeat(most, many))
            text += [k for k, _, _ in parts]
            top.append(most), mass.append(np.add.reduceat(a, at)), mean.append(np.add.reduceat(a[:, None] * h, at, axis=0))
        at = np.flatnonzero(np.diff(text, prepend=-1))
        top = np.concatenate(top)
        a = np.exp(top - np.maximum.reduceat(top, at)[text])
        z = np.add.reduceat(a[:, None] * np.concatenate(mean), at, axis=0) / np.add.reduceat(a * np.concatenate(mass), at)[:, None]
        return _output(self.p, z).astype(np.float64)


def _encoded(p: dict[str, np.ndarray], x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(encoding, the two sides of the gate, attention) of each passage."""
    h = np.tanh(x @ p["w"] + p["b"])
    t, s = np.tanh(h @ p["v"]), 1 / (1 + np.exp(-(h @ p["u"])))
    return h, t, s, (t * s) @ p["g"]


def _output(p: dict[str, np.ndarray], z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z @ p["c"] + p["d"], -40, 40)))


def _forward(p: dict[str, np.ndarray], x: np.ndarray, many: np.ndarray) -> dict[str, np.ndarray]:
    at = np.cumsum(many) - many
    h, t, s, e = _encoded(p, x)
    e = np.exp(e - np.repeat(np.maximum.reduceat(e, at), many))
    a = e / np.repeat(np.add.reduceat(e, at), many)
    z = np.add.reduceat(a[:, None] * h, at, axis=0)
    return {"h": h, "t": t, "s": s, "a": a, "z": z, "y": _output(p, z), "at": at}


def _gradient(p: dict[str, np.ndarray], x: np.ndarray, many: np.ndarray, label: np.ndarray) -> dict[str, np.ndarray]:
    f = _forward(p, x, many)
    dy = (f["y"] - label) / len(label)
    dz = np.repeat(dy[:, None] * p["c"], many, axis=0)
    da = (dz * f["h"]).sum(axis=1)
    de = f["a"] * (da - np.repeat(np.add.reduceat(f["a"] * da, f["at"]), many))
    dts = de[:, None] * p["g"]
    dt, ds = dts * f["s"] * (1 - f["t"] ** 2), dts * f["t"] * f["s"] * (1 - f["s"])
    dh = (f["a"][:, None] * dz + dt @ p["v"].T + ds @ p["u"].T) * (1 - f["h"] ** 2)
    return {"w": x.T @ dh, "b": dh.sum(axis=0), "v": f["h"].T @ dt, "u": f["h"].T @ ds, "g": (f["t"] * f["s"]).T @ de, "c": f["z"].T @ dy, "d": dy.sum()}


def fit(x: np.ndarray, many: np.ndarray, label: np.ndarray, hidden: int = 24, gate: int = 12, steps: int = 400, rate: float = 0.02, decay: float = 1e-4, seed: int = 11) -> Attention:
    """Adam on the whole training set, a fixed number of steps from a fixed seed."""
    rng = np.random.default_rng(seed)
    mean, scale = x.mean(axis=0), np.maximum(x.std(axis=0), LEAST_SPREAD)
    x = ((x - mean) / scale).astype(np.float32)
    new = lambda *s: rng.normal(0, 1 / np.sqrt(s[0]), s).astype(np.float32)
    p = {"w": new(x.shape[1], hidden), "b": np.zeros(hidden, np.float32), "v": new(hidden, gate), "u": new(hidden, gate), "g": new(gate), "c": new(hidden), "d": np.float32(0)}
    m, s = {k: np.zeros_like(v) for k, v in p.items()}, {k: np.zeros_like(v) for k, v in p.items()}
    for step in range(1, steps + 1):
        grad = _gradient(p, x, many, label)
        for k in p:
            g = grad[k] + decay * p[k]
            m[k] = 0.9 * m[k] + 0.1 * g
            s[k] = 0.999 * s[k] + 0.001 * g * g
            p[k] = (p[k] - rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(s[k] / (1 - 0.999**step)) + 1e-8)).astype(np.float32)
    return Attention(mean.astype(np.float32), scale.astype(np.float32), p)


def learn(docs: DataFrame, labels: DataFrame, may_learn: Column, sample: int = 4000, most_passages: int = 60_000, id_col: str = "doc_id", text_col: str = "text") -> Attention | None:
    """Fit on at most ``sample`` labelled documents (``may_learn`` is a condition on the labels' doc_id).

    Documents are taken in order of the hash of their id while their passages are at
    most ``most_passages`` together; longer ones that no longer fit are passed over. So
    what reaches the driver has a bound in rows and in bytes. Rows of equal id learn as
    documents of their own with the id's label.
    """
    small_batches(docs.sparkSession)
    known = labels.where(may_learn & F.col("quality").isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max("quality").alias("quality"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    some = texts(docs, id_col, text_col).join(F.broadcast(chosen), "doc_id")
    size = F.greatest(F.lit(1), F.ceil(F.octet_length("text") / PASSAGE))
    room, fit_ids = most_passages, []
    for r in some.groupBy("doc_id").agg(F.sum(size).alias("n")).orderBy(F.xxhash64("doc_id"), "doc_id").collect():  # at most ``sample`` rows
        if r.n <= room:
            room -= r.n
            fit_ids.append(r.doc_id)
    if not fit_ids:
        return None
    kind = some.schema["doc_id"].dataType
    ids = pa.table({"doc_id": pa.array(fit_ids, to_arrow_type(kind))})  # an Arrow table reaches executors without Python workers of its own
    taken = docs.sparkSession.createDataFrame(ids, T.StructType([T.StructField("doc_id", kind)]))
    src = some.join(F.broadcast(taken), "doc_id", "left_semi").select("doc_id", "quality", "text")
    schema = pa.schema([("doc_id", to_arrow_type(kind)), ("quality", pa.int64()), ("x", pa.binary())])

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            x, many = passages(column_bytes(batch), np.float16)
            parts = np.split(x, np.cumsum(many)[:-1])
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("quality").cast(pa.int64()), pa.array([q.tobytes() for q in parts], pa.binary())], schema=schema)

    got = sorted(src.mapInArrow(tidy(run), f"doc_id {kind.simpleString()}, quality long, x binary").collect(), key=lambda r: (r.doc_id, r.x))
    if not got:
        return None
    bags = [np.frombuffer(r.x, np.float16).reshape(-1, WIDTH) for r in got]
    return fit(np.concatenate(bags).astype(np.float32), np.array([len(b) for b in bags]), np.array([r.quality for r in got], dtype=np.float32))


def score(docs: DataFrame, model: Attention | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, score) of every document."""
    small_batches(docs.sparkSession)
    src = texts(docs, id_col, text_col)
    kind = src.schema["doc_id"].dataType

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            raw = column_bytes(batch)
            y = model.scores(raw) if model is not None else np.full(len(raw), 0.5)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(to_arrow_type(kind)), pa.array(y)], names=["doc_id", "score"])

    return src.mapInArrow(tidy(run), f"doc_id {kind.simpleString()}, score double")


def with_score(docs: DataFrame, model: Attention | None, text_col: str = "text") -> DataFrame:
    """The rows with quality_score added."""
    small_batches(docs.sparkSession)

    def add(batch: pa.RecordBatch) -> list[pa.Array]:
        raw = [t or b"" for t in column_bytes(batch, text_col)]
        return [pa.array(model.scores(raw) if model is not None else np.full(len(raw), 0.5))]

    return extended(docs, add, "quality_score double")


#: A document with a score of at least this is of quality 1.
THRESHOLD = 0.7


def held_out(id_col: str = "doc_id") -> Column:
    return F.crc32(F.col(id_col).cast("string")) % 4 == 2


def quality_report(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """op6: doc_id, held_out, score, predicted."""
    model = learn(docs, labels, ~held_out())
    return score(docs, model).select("doc_id", F.coalesce(held_out(), F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
