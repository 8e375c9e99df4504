"""Deleted interpolation of n-gram estimates, with corpus counts served to blocks.

Counts. Documents are dealt to blocks of bounded size by a hash. Each block asks
for its distinct n-grams (all orders), telling how often its training documents
hold them; requests go to buckets by n-gram hash, sorted and packed; a bucket
sums them and answers each request with corpus counts. Text is shuffled once, and
a frequent n-gram costs at most one entry a block. Words are known by 64-bit
hashes, longer n-grams by 40 bits within their bucket.

Model. p(w | h) mixes 1/(V+1) and the maximum-likelihood estimates of the orders
whose context was seen in training, with weights by the longest seen context and the
bucket of its frequency, so the probabilities of all words after any context sum to
1. Expectation-maximisation learns the weights on deleted counts: every training
token is held out once, its own occurrence taken off all counts (leave one out).
Tokens enter EM as a histogram of quantised likelihood ratios, whose size does not
depend on the data. A bucket without any token takes the weights of all tokens of
its longest context together.

A null text is empty; an empty text has its end as its only token. If there are
no training documents, N and V are 0 and every token has probability 1/(V+1).
"""

from __future__ import annotations

import math
import struct
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from .common import ROLL, bulk_word_hashes, cut_lineage, mix

START, END = np.uint64(0x5354415254), np.uint64(0x454E44)
_LOW40 = np.uint64((1 << 40) - 1)
CONTEXT_BUCKETS, STEPS, BINS = 24, 3, 256  # log2 buckets of context counts; histogram steps per doubling; bins an order


def text_tokens(texts: list[bytes], chunk: int = 1 << 20) -> tuple[np.ndarray, np.ndarray]:
    """(hashes of all tokens, an end after each text; tokens of each text)."""
    words, count = bulk_word_hashes(texts, True, chunk)
    return np.insert(words, np.cumsum(count), END), count + 1


def gram_keys(tokens: np.ndarray, count: np.ndarray, order: int, buckets: int) -> list[np.ndarray]:
    """Keys of the n-grams ending at each token for orders 1..order; the bucket is in the top bits."""
    first = np.cumsum(count) - count
    place = np.arange(len(tokens)) - np.repeat(first, count)
    keys, h = [tokens], tokens
    for k in range(1, order):
        prev = np.full(len(tokens), START, dtype=np.uint64)
        prev[k:] = tokens[: len(tokens) - k]
        prev[place < k] = START + np.uint64(k)
        h = mix(h * np.uint64(ROLL) + prev)
        keys.append((bucket_of(h, buckets) << np.uint64(40)) | (h & _LOW40))
    return keys


def bucket_of(h: np.ndarray, buckets: int) -> np.ndarray:
    return ((h >> np.uint64(40)) * np.uint64(buckets)) >> np.uint64(24)


def _distinct(keys: list[np.ndarray], buckets: int) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Per order: distinct keys sorted by bucket, each token's place among them, and where each bucket starts."""
    out = []
    for k, key in enumerate(keys):
        u, inv = np.unique(key, return_inverse=True)
        b = bucket_of(u, buckets) if k == 0 else u >> np.uint64(40)
        out.append((u, inv, np.searchsorted(b, np.arange(buckets + 1, dtype=np.uint64))))
    return out


def _pack(keys: np.ndarray, order: int) -> bytes:
    if order:
        low = keys & _LOW40
        gaps = np.diff(low, prepend=np.uint64(0))
        if not len(gaps) or gaps.max() < 1 << 32:
            return b"\1" + gaps.astype(np.uint32).tobytes()
    return b"\0" + keys.tobytes()


def _unpack(raw: bytes, bucket: int) -> np.ndarray:
    if raw[:1] == b"\1":
        return np.cumsum(np.frombuffer(raw, np.uint32, offset=1), dtype=np.uint64) | np.uint64(bucket << 40)
    return np.frombuffer(raw, np.uint64, offset=1)


def _small(n: np.ndarray) -> bytes:
    kind = np.uint8 if not len(n) or n.max() < 256 else np.uint32 if n.max() < 1 << 32 else np.uint64
    return kind().itemsize.to_bytes(1, "little") + n.astype(kind).tobytes()


def _ints(raw: bytes) -> np.ndarray:
    return np.frombuffer(raw, {1: np.uint8, 4: np.uint32, 8: np.uint64}[raw[0]], offset=1).astype(np.int64)


_ASK = pa.schema([("bucket", pa.int32()), ("block", pa.int64()), ("ask", pa.list_(pa.binary())), ("have", pa.list_(pa.binary()))])
_SAY = pa.schema([("block", pa.int64()), ("bucket", pa.int32()), ("counts", pa.binary()), ("words", pa.int64()), ("tokens", pa.int64())])


def _raw(table: pa.Table) -> list[bytes]:
    return table.column("text").cast(pa.binary()).to_pylist()


def _block_keys(table: pa.Table, order: int, buckets: int):
    tokens, count = text_tokens(_raw(table))
    train = table.column("train").to_numpy()
    return tokens, count, train, _distinct(gram_keys(tokens, count, order, buckets), buckets)


def _requests(order: int, buckets: int):
    def run(table: pa.Table) -> pa.Table:
        _, count, train, per = _block_keys(table, order, buckets)
        weight = np.repeat(train, count)
        have = [np.bincount(inv[weight], minlength=len(u)) for u, inv, _ in per]
        rows = []
        block = table.column("block")[0].as_py()
        for b in range(buckets):
            cut = [slice(at[b], at[b + 1]) for _, _, at in per]
            rows.append((b, block, [_pack(u[c], k) for k, ((u, _, _), c) in enumerate(zip(per, cut, strict=True))], [_small(h[c]) for h, c in zip(have, cut, strict=True)]))
        return pa.table([pa.array(list(c), f.type) for c, f in zip(zip(*rows, strict=True), _ASK, strict=True)], schema=_ASK)

    return run


def _answers(order: int):
    def run(table: pa.Table) -> pa.Table:
        bucket = table.column("bucket")[0].as_py()
        asks, haves = table.column("ask").to_pylist(), table.column("have").to_pylist()
        answers: list[list[np.ndarray]] = [[] for _ in asks]
        words = tokens = 0
        for k in range(order):
            keys = [_unpack(a[k], bucket) for a in asks]
            got = np.concatenate([_ints(h[k]) for h in haves])
            u, inv = np.unique(np.concatenate(keys), return_inverse=True)
            total = np.zeros(len(u), dtype=np.int64)
            np.add.at(total, inv, got)
            if k == 0:
                words, tokens = int((total > 0).sum()), int(total.sum())
            for a, part in zip(answers, np.split(total[inv], np.cumsum([len(x) for x in keys])[:-1]), strict=True):
                a.append(part)
        packer = zstandard.ZstdCompressor(level=1)
        sent = [packer.compress(_lists([_small(x) for x in a])) for a in answers]
        n = len(sent)
        return pa.table([table.column("block"), table.column("bucket"), pa.array(sent, pa.binary()), pa.array([words] * n, pa.int64()), pa.array([tokens] * n, pa.int64())], schema=_SAY)

    return run


def _lists(parts: list[bytes]) -> bytes:
    return b"".join(struct.pack("<Q", len(p)) + p for p in parts)


def _unlists(raw: bytes) -> list[bytes]:
    out, at = [], 0
    while at < len(raw):
        n = struct.unpack_from("<Q", raw, at)[0]
        out.append(raw[at + 8 : at + 8 + n])
        at += 8 + n
    return out


def _counted(order: int, buckets: int, id_type: pa.DataType):
    """A block and its answers to one row: per document the base figures, per token the counts of each order."""
    schema = _coded(id_type)

    def run(key: tuple, table: pa.Table, said: pa.Table) -> pa.Table:
        _, count, train, per = _block_keys(table, order, buckets)
        said = said.sort_by("bucket")
        n, v = sum(said.column("tokens").to_pylist()), sum(said.column("words").to_pylist())
        replies = [[_ints(x) for x in _unlists(zstandard.decompress(c))] for c in said.column("counts").to_pylist()]
        counts = [np.concatenate([r[k] for r in replies])[inv] for k, (_, inv, _) in enumerate(per)]
        starts = np.cumsum(count) - count
        base = np.add.reduceat(np.log10(counts[0] + 1.0), starts) - count * math.log10(n + v + 1)
        known = np.add.reduceat((counts[0] > 0).astype(np.int64), starts)
        ends = int(counts[0][starts[0] + count[0] - 1])  # training documents: the count of the end
        codes = zstandard.ZstdCompressor(level=3).compress(_lists([_small(c) for c in counts]))
        cols = [table.column("doc_id").combine_chunks(), pa.array(train), pa.array(count), pa.array(known), pa.array(base)]
        row = [pa.ListArray.from_arrays(pa.array([0, len(count)], pa.int32()), c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c) for c in cols]
        return pa.table([*row, pa.array([n]), pa.array([v]), pa.array([ends]), pa.array([codes], pa.binary())], schema=schema)

    return run


def _coded(id_type: pa.DataType) -> pa.Schema:
    return pa.schema([("doc_id", pa.list_(id_type)), ("train", pa.list_(pa.bool_())), ("n_tokens", pa.list_(pa.int64())), ("n_known", pa.list_(pa.int64())), ("base", pa.list_(pa.float64())), ("n", pa.int64()), ("v", pa.int64()), ("ends", pa.int64()), ("codes", pa.binary())])


def coded_blocks(docs: DataFrame, train: Column, order: int, block_bytes: int = 8 << 20, bucket_bytes: int = 24 << 20) -> DataFrame:
    """One row per block: documents with their base figures, and every token's corpus counts."""
    src = docs.select("doc_id", "text", train.alias("train"))
    total = src.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    size = int(block_bytes * max(1.0, math.sqrt(total / (64 << 30))))  # blocks grow with the root of the data, so that requests stay large
    blocks, buckets = max(1, -(-total // size)), max(1, min(1 << 20, -(-total // max(bucket_bytes, 2 * size if size > block_bytes else 0))))
    src = src.withColumn("block", F.pmod(F.xxhash64("doc_id", "text"), F.lit(blocks)))
    asks = src.groupBy("block").applyInArrow(_requests(order, buckets), "bucket int, block long, ask array<binary>, have array<binary>")
    says = asks.groupBy("bucket").applyInArrow(_answers(order), "block long, bucket int, counts binary, words long, tokens long")
    kind = docs.schema["doc_id"].dataType
    out = f"doc_id array<{kind.simpleString()}>, train array<boolean>, n_tokens array<long>, n_known array<long>, base array<double>, n long, v long, ends long, codes binary"
    return src.groupBy("block").cogroup(says.groupBy("block")).applyInArrow(_counted(order, buckets, to_arrow_type(kind)), out)


def _ratios(codes: bytes, count: np.ndarray, n: int, v: int, ends: int, order: int, gone: int) -> tuple[np.ndarray, np.ndarray]:
    """(bucket, likelihood ratio of each order to 1/(V+1)) of each token; ``gone`` occurrences are taken off.

    The bucket is that of the frequency of the longest context seen, after those of
    shorter contexts; contexts that begin with the start of a text count its texts.
    """
    counts = [_ints(x) for x in _unlists(zstandard.decompress(codes))]
    first = np.cumsum(count) - count
    ratio = np.zeros((order, len(counts[0])))
    longest, context = np.zeros(len(counts[0]), dtype=np.int64), np.zeros(len(counts[0]), dtype=np.int64)
    for k in range(order):
        if k:
            of = np.empty_like(counts[0])
            of[1:] = counts[k - 1][:-1]
            of[first] = ends
            of = of - gone
            longest[of > 0], context = k, np.where(of > 0, of, context)
        else:
            of = np.full(len(counts[0]), n - gone)
        ratio[k] = np.where(of > 0, np.maximum(counts[k] - gone, 0) / np.maximum(of, 1), 0.0) * (v + 1)
    frequency = np.minimum(np.ceil(np.log2(context + 1)).astype(np.int64), CONTEXT_BUCKETS - 1)
    return longest * CONTEXT_BUCKETS + frequency, ratio


def _histogram(order: int):
    schema = pa.schema([("key", pa.int64()), ("n", pa.int64())])

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            for row in batch.to_pylist():
                count = np.array(row["n_tokens"], dtype=np.int64)
                use = np.repeat(np.array(row["train"], dtype=bool), count)
                if not use.any():
                    continue
                bucket, ratio = _ratios(row["codes"], count, row["n"], row["v"], row["ends"], order, 1)
                key = bucket[use]
                for r in ratio:
                    r = r[use]
                    level = np.where(r > 0, np.clip(np.rint(np.log2(np.maximum(r, 1e-300)) * STEPS) + BINS // 2, 1, BINS - 1), 0).astype(np.int64)
                    key = key * BINS + level
                k, n = np.unique(key, return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(k), pa.array(n)], schema=schema)

    return run


@dataclass(frozen=True)
class Weights:
    """Mixture weights of 1/(V+1) and of each order: a row for each longest seen context (its words), and within it for each bucket of its frequency."""

    rows: tuple[tuple[float, ...], ...]


def learn_weights(hist: dict[int, int], order: int, rounds: int = 100) -> Weights:
    """EM on the histogram of held-out tokens."""
    keys, n = np.array(list(hist), dtype=np.int64), np.array(list(hist.values()), dtype=float)
    ratio = np.ones((len(keys), order + 1))
    for k in range(order, 0, -1):
        level = keys % BINS
        ratio[:, k] = np.where(level > 0, 2.0 ** ((level - BINS // 2) / STEPS), 0.0)
        keys = keys // BINS

    def em(pick: np.ndarray, most: int) -> np.ndarray:
        """Weights of 1/(V+1) and of the orders up to ``most``; higher ones have no estimate there."""
        w = np.full(most + 1, 1.0 / (most + 1))
        x, m = ratio[pick][:, : most + 1], n[pick]
        for _ in range(rounds):
            part = x * w
            new = (part / part.sum(axis=1, keepdims=True) * m[:, None]).sum(axis=0) / m.sum()
            if np.abs(new - w).max() < 1e-9:
                break
            w = new
        w = np.maximum(w, 1e-6)  # no text is impossible
        return np.concatenate((w / w.sum(), np.zeros(order - most)))

    seen = keys // CONTEXT_BUCKETS if len(keys) else keys
    rows = []
    for longest in range(order):
        own = seen == longest
        whole = em(own, longest + 1) if own.any() else em(np.ones(len(keys), dtype=bool), longest + 1) if len(keys) else np.array([1.0] + [0.0] * order)
        for b in range(CONTEXT_BUCKETS):
            pick = keys == longest * CONTEXT_BUCKETS + b
            rows.append(tuple((em(pick, longest + 1) if pick.any() else whole).tolist()))
    return Weights(tuple(rows))


def _scores(order: int, weights: Weights, id_type: pa.DataType):
    table = np.array(weights.rows)
    schema = pa.schema([("doc_id", id_type), ("held_out", pa.bool_()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("train_tokens", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64())])

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            for i in range(batch.num_rows):
                row = {c: batch.column(c)[i] for c in batch.schema.names}
                count = row["n_tokens"].values.to_numpy()
                n, v, ends = (row[c].as_py() for c in ("n", "v", "ends"))
                bucket, ratio = _ratios(row["codes"].as_py(), count, n, v, ends, order, 0)
                w = table[bucket]
                p = w[:, 0] + sum(w[:, k + 1] * ratio[k] for k in range(order))
                score = np.add.reduceat(np.log10(p), np.cumsum(count) - count) - count * math.log10(v + 1)
                held = pa.array(~row["train"].values.to_numpy(zero_copy_only=False))
                yield pa.RecordBatch.from_arrays([row["doc_id"].values, held, row["n_tokens"].values, row["n_known"].values, pa.array(np.full(len(count), n)), row["base"].values, pa.array(score)], schema=schema)

    return run


def score_documents(docs: DataFrame, train: Column, order: int = 2, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score; ``train`` says which rows to learn from."""
    src = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"), F.coalesce(train, F.lit(False)).alias("_train"))
    kind = src.schema["doc_id"].dataType
    coded = cut_lineage(coded_blocks(src, F.col("_train"), order))
    hist = coded.select("train", "n_tokens", "n", "v", "ends", "codes").mapInArrow(_histogram(order), "key long, n long").groupBy("key").agg(F.sum("n").alias("n")).collect()
    weights = learn_weights({r.key: r.n for r in hist}, order)
    return coded.mapInArrow(_scores(order, weights, to_arrow_type(kind)), f"doc_id {kind.simpleString()}, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")
