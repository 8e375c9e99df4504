"""Improbable-feature digests of documents.

For every byte window the entropy of its bytes is kept in exact integer
arithmetic; windows whose entropy lies far from that of ordinary text are rare.
Each run of windows names its rarest (leftmost of equals), and windows named
often enough become features. Their hashes go into chained Bloom filters, a new
filter starting when one is full. Likeness is the overlap of filter bits,
normalised so that 0 is what chance gives and 1 is equality.

Every digest has a part of short windows; texts of 320 characters or more have one
of long windows too. Two digests are compared by their long windows if both have
them, by their short ones if not, so any two texts can be found alike. A part
without any feature has the text itself as its only feature, so equal texts always
have equal digests. A null text is empty; the empty text's digest equals only itself.

The edited text needs the next document by id. Ids are cut into ranges by their
quantiles, documents are shuffled once by range, and the first document of each
range is also sent to the range before, so no task sees more than its range.
Equal ids follow each other in order of their text; a null id comes first and is
never the next of the last document.
"""

from __future__ import annotations

import base64
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import column_bytes, mix, sha256_hex, small_batches, texts, to_batch, window_hashes, window_minimum

WINDOW, SHORT_WINDOW, SHORT_CHARS = 64, 12, 320
RUN, VOTES = 64, 16  # windows in a run; runs that must name a feature
SHORT_RUN, SHORT_VOTES = 8, 2
FILTER_BITS, FILTER_FEATURES, PROBES = 2048, 160, 5
#: Entropy of ordinary text as a share of a window's largest entropy, and the least share that a feature may have.
ORDINARY, LEAST = 0.68, 0.10
_SCALE = 1 << 20
_BYTE_VALUE = mix(np.arange(1, 257, dtype=np.uint64))
_POP = np.array([bin(i).count("1") for i in range(256)], dtype=np.uint16)


def _steps(width: int) -> np.ndarray:
    """g(c) - g(c-1) in fixed point for g(c) = c log2 c, c up to width."""
    c = np.arange(width + 1, dtype=np.float64)
    g = np.rint(np.where(c > 0, c * np.log2(np.maximum(c, 1)), 0) * _SCALE).astype(np.int64)
    return np.concatenate(([0], np.diff(g)))


def _neighbours(t: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """For each byte, how often it occurs among itself and the width-1 bytes after it, and before it."""
    n = len(t)
    after, before = np.ones(n, np.uint8), np.ones(n, np.uint8)
    block = 1 << 16
    for lo in range(0, n, block):
        hi = min(n, lo + block)
        s = t[lo : min(n, hi + width)]
        f, own = after[lo:hi], hi - lo
        for k in range(1, min(width, len(s))):
            same = (s[k:] == s[:-k]).view(np.uint8)
            f[: min(own, len(same))] += same[:own]
            before[lo + k : lo + k + min(own, len(same))] += same[:own]
    return after, before


def rarity(t: np.ndarray, width: int) -> np.ndarray:
    """Rank of each window, small for rare ones; exact integers, so equal windows rank equally anywhere."""
    n = len(t) - width + 1
    after, before = _neighbours(t, width)
    step = _steps(width)
    first = int(step.cumsum()[np.bincount(t[:width], minlength=256)].sum())
    load = np.empty(n, dtype=np.int64)
    load[0] = first
    if n > 1:
        np.cumsum(step[before[width:]] - step[after[: n - 1]], out=load[1:])
        load[1:] += first
    most = int(width * np.log2(width) * _SCALE)
    share = (most - load) * 1000 // most
    return np.where(share < LEAST * 1000, 1 << 20, 1000 - np.abs(share - int(ORDINARY * 1000)))


def feature_places(buf: np.ndarray, starts: list[int], ends: list[int], width: int, run: int, votes: int) -> list[np.ndarray]:
    """Places of the features of each text starts[k]..ends[k] of a buffer."""
    none = np.empty(0, dtype=np.int64)
    if len(buf) < width:
        return [none] * len(starts)
    rank = rarity(buf, width)
    key = (rank << 40) | np.arange(len(rank), dtype=np.int64)
    low = window_minimum(key, run) if len(key) >= run else key[:0]
    out = []
    for a, b in zip(starts, ends, strict=True):
        last = b - width  # the last window's place
        if last < a:
            out.append(none)
            continue
        named = low[a : last - run + 2] if last - a + 1 >= run else key[a : last + 1].min()[None]
        named = named[(named >> 40) < (1 << 20)] & ((1 << 40) - 1)
        places, count = np.unique(named, return_counts=True)
        often = places[count >= votes]
        out.append(often if len(often) else places)
    return out


Part = tuple[np.ndarray, int]  # filters as rows of bytes, features
Digest = tuple[Part | None, Part, str]  # part of long windows, part of short ones, both as a string


def digest_texts(items: list[tuple[bytes, int]]) -> list[Digest]:
    """The digest of each (text, its characters)."""
    long = [k for k, (_, n) in enumerate(items) if n >= SHORT_CHARS]
    wide = dict(zip(long, _parts([items[k][0] for k in long], WINDOW, RUN, VOTES), strict=True))
    narrow = _parts([t for t, _ in items], SHORT_WINDOW, SHORT_RUN, SHORT_VOTES)
    out: list[Digest] = []
    for k, part in enumerate(narrow):
        own = wide.get(k)
        name = _name(part, SHORT_WINDOW)
        out.append((own, part, name if own is None else f"{_name(own, WINDOW)}|{name}"))
    return out


def _parts(raw: list[bytes], width: int, run: int, votes: int) -> list[Part]:
    joined = b"".join(raw)
    buf = np.frombuffer(joined, np.uint8)
    cuts = np.concatenate(([0], np.cumsum([len(t) for t in raw], dtype=np.int64))).tolist()
    found = feature_places(buf, cuts[:-1], cuts[1:], width, run, votes)
    keys = window_hashes(_BYTE_VALUE[buf], width)
    out = []
    for t, places in zip(raw, found, strict=True):
        h = keys[places] if len(places) else np.array([xxhash.xxh3_64_intdigest(t)], dtype=np.uint64)
        out.append(_filters(h[np.sort(np.unique(h, return_index=True)[1])]))
    return out


def _filters(h: np.ndarray) -> Part:
    n = len(h)
    bits = np.zeros((-(-n // FILTER_FEATURES), FILTER_BITS), dtype=np.uint8)
    link = np.arange(n) // FILTER_FEATURES
    for p in range(PROBES):
        bits[link, ((h >> np.uint64(11 * p)) & np.uint64(FILTER_BITS - 1)).astype(np.int64)] = 1
    return np.packbits(bits, axis=1), n


def _name(part: Part, width: int) -> str:
    return f"{width}.{part[1]}." + base64.b64encode(part[0].tobytes()).decode()


def likeness(a: Digest, b: Digest) -> float:
    """Normalised bit overlap of two digests, 0 to 1, in the longest windows that both have."""
    if a[2] == b[2]:
        return 1.0
    if a[0] is not None and b[0] is not None:
        return _overlap(a[0], b[0])
    return _overlap(a[1], b[1])


def _overlap(a: Part, b: Part) -> float:
    """Each filter of the shorter chain takes its best partner."""
    if a[1] > b[1]:
        a, b = b, a
    x, y = a[0], b[0]
    ones_x, ones_y = _POP[x].sum(axis=1).astype(float), _POP[y].sum(axis=1).astype(float)
    total, weight = 0.0, 0
    for k in range(len(x)):
        common = _POP[x[k] & y].sum(axis=1)
        chance = ones_x[k] * ones_y / FILTER_BITS
        room = np.minimum(ones_x[k], ones_y) - chance
        best = np.max(np.where(room > 0, (common - chance) / np.maximum(room, 1e-9), 0.0))
        n = min(FILTER_FEATURES, a[1] - k * FILTER_FEATURES)
        total += n * min(1.0, max(0.0, float(best)))
        weight += n
    return total / weight


def fingerprint_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fingerprint) of every text: a map over the scan, without a shuffle."""
    small_batches(docs.sparkSession)
    src = texts(docs, id_col, text_col)
    field = pa.string()

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            raw = column_bytes(batch)
            got = digest_texts([(t, len(t.decode())) for t in raw])
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([g[2] for g in got], field)], names=["doc_id", "fingerprint"])

    return src.mapInArrow(run, f"doc_id {src.schema['doc_id'].dataType.simpleString()}, fingerprint string")


def range_of(value: Column, bounds: Column) -> Column:
    """How many of the sorted bounds (an array) are at most the value, by binary search; 0 for null."""
    start = F.struct(F.lit(0).alias("lo"), (F.size(bounds) + 1).alias("hi"))

    def halve(acc: Column, _: Column) -> Column:
        mid = F.floor((acc["lo"] + acc["hi"]) / 2).cast("int")
        open_ = acc["hi"] - acc["lo"] > 1
        below = F.coalesce(F.get(bounds, mid - 1) <= value, F.lit(False))
        return F.struct(F.when(open_ & below, mid).otherwise(acc["lo"]).alias("lo"), F.when(open_ & ~below, mid).otherwise(acc["hi"]).alias("hi"))

    rounds = F.sequence(F.lit(0), F.ceil(F.log2(F.size(bounds) + 2)).cast("int"))
    return F.aggregate(rounds, start, halve, lambda acc: acc["lo"])


#: Ranges of ids at most; beyond this number times ``range_bytes`` of text, ranges grow (a task streams its range, whatever its size).
RANGES = 100_000


def with_next(docs: DataFrame, range_bytes: int = 16 << 20) -> DataFrame:
    """Rows (part, ahead, doc_id, text) dealt by id range; ahead = 1 marks the first document of the range that follows.

    Bounds and first ids are small tables that are sent along, so documents are read
    once. Ids of a type that has no quantiles (strings) are dealt by their order among
    the distinct ids of a hash sample.
    """
    spark, kind = docs.sparkSession, docs.schema["doc_id"].dataType
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(1, min(RANGES, size // range_bytes))
    if n == 1:
        marks = []
    elif isinstance(kind, T.NumericType):
        marks = docs.agg(F.percentile_approx("doc_id", [k / n for k in range(1, n)], 100 * n)).first()[0] or []
    else:
        ids = sorted(r[0] for r in docs.select("doc_id").where("doc_id is not null").orderBy(F.xxhash64("doc_id")).limit(20 * n).collect())
        marks = ids[20::20]
    held = spark.createDataFrame([(sorted(set(marks)),)], T.StructType([T.StructField("_bounds", T.ArrayType(kind))]))
    placed = docs.crossJoin(F.broadcast(held)).withColumn("part", range_of(F.col("doc_id"), F.col("_bounds"))).drop("_bounds")
    firsts = sorted(placed.groupBy("part").agg(F.min("doc_id").alias("first")).where("first is not null").collect(), key=lambda r: r.part)
    before = [(r.first, firsts[k - 1].part) for k, r in enumerate(firsts)]  # the first range's goes to the last range
    prev = spark.createDataFrame(before, T.StructType([T.StructField("_first", kind), T.StructField("_prev", T.IntegerType())]))
    rows = placed.join(F.broadcast(prev), F.col("doc_id") == F.col("_first"), "left")
    one = lambda part, ahead: F.struct(part.alias("part"), F.lit(ahead).alias("ahead"))
    at = F.when(F.col("_prev").isNull(), F.array(one(F.col("part"), 0))).otherwise(F.array(one(F.col("part"), 0), one(F.col("_prev"), 1)))
    rows = rows.select(F.explode(at).alias("_at"), "doc_id", "text").select("_at.part", "_at.ahead", "doc_id", "text")
    return rows.repartition("part").sortWithinPartitions("part", "ahead", "doc_id", "text")


def edited_fingerprints(docs: DataFrame, flush_bytes: int = 1 << 18) -> DataFrame:
    """op1: digests of every text and of its edited text, and their likeness."""
    small_batches(docs.sparkSession)
    src = texts(docs)
    from pyspark.sql.pandas.types import to_arrow_type

    kind = src.schema["doc_id"].dataType
    schema = pa.schema([("doc_id", to_arrow_type(kind)), ("n_chars", pa.int64()), ("edited_sha256", pa.string()), ("fingerprint", pa.string()), ("edited_fingerprint", pa.string()), ("near_edited", pa.float64()), ("near_next", pa.float64())])

    def answer(held: list[tuple[object, str]], follower: str) -> pa.RecordBatch:
        own = [t for _, t in held] + [follower]
        edited = [t[: len(t) - len(t) // 4] + own[k + 1][: len(t) // 4] for k, (_, t) in enumerate(held)]
        raw = [t.encode() for t in edited]
        got = digest_texts([(t.encode(), len(t)) for t in own] + [(b, len(t)) for b, t in zip(raw, edited, strict=True)])
        rows = []
        for k, (i, t) in enumerate(held):
            e = got[len(own) + k]
            rows.append((i, len(t), sha256_hex(raw[k]), got[k][2], e[2], likeness(got[k], e), likeness(got[k], got[k + 1])))
        return to_batch(rows, schema)

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[object, str]] = []
        size, part, over = 0, None, False
        for batch in it:
            for p, ahead, i, t in zip(*(batch.column(c).to_pylist() for c in ("part", "ahead", "doc_id", "text")), strict=True):
                if p != part:
                    if held:  # a range without a follower: its only next document is its first
                        yield answer(held, held[0][1])
                    held, size, part, over = [], 0, p, False
                if over:
                    continue
                if held and (ahead or size >= flush_bytes):
                    yield answer(held, t)
                    held, size = [], 0
                if ahead:
                    over = True
                else:
                    held.append((i, t))
                    size += len(t)
        if held:
            yield answer(held, held[0][1])

    out = ", ".join(f"{f.name} {s}" for f, s in zip(schema, [kind.simpleString(), "long", "string", "string", "string", "double", "double"], strict=True))
    return with_next(src).mapInArrow(run, out)
