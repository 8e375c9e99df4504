"""The bigram index as packed blocks: lists of many sequences in few rows, joined inside Arrow batches.

Sequences are numbered in chunks of ``CHUNK``; a row holds the postings of one bigram
in one chunk as sorted numbers ``sequence in chunk * 2**SHIFT + start``. Shifted start
positions are then a difference of numbers, so two lists of a chunk are joined by
intersecting two arrays, and the sequences of a pattern are counted without their
ids. Files are ordered by bigram, so the lists of few bigrams are few pages; the lists
of a chunk meet in one task, which counts all candidates there. For counts only.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

from ..functions import matching
from ..template import PatternTemplate

CHUNK, SHIFT = 4_096, 32
#: Symbols up to which a filter names them, so that pages without them are not read.
NAMED = 200
#: Candidates that one answer may name; each is worked on in every chunk.
CELLS = 50_000


def _blocks(symbol_type: pa.DataType, chunk: int):
    schema = pa.schema([("x", symbol_type), ("y", symbol_type), ("chunk", pa.int64()), ("keys", pa.list_(pa.int64()))])

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        task, done = TaskContext.get().partitionId(), 0
        for batch in it:
            for lo in range(0, batch.num_rows, chunk):
                codes, names, row, place = matching.flat(batch.column("syms").slice(lo, chunk))
                n = len(codes) - 1
                at = np.flatnonzero((row[:-1] == row[1:]) & (codes[:-1] >= 0) & (codes[1:] >= 0)) if n > 0 else np.empty(0, np.int64)
                gram = codes[at] * len(names) + codes[at + 1]
                order = np.argsort(gram, kind="stable")
                gram, at = gram[order], at[order]
                head = np.flatnonzero(np.concatenate(([True], gram[1:] != gram[:-1]))) if len(gram) else np.empty(0, np.int64)
                keys = pa.ListArray.from_arrays(pa.array(np.concatenate((head, [len(gram)])).astype(np.int32)), pa.array((row[at] << SHIFT) + place[at] + 1))
                first, second = (names.take(pa.array(c)).cast(symbol_type) for c in (gram[head] // max(1, len(names)), gram[head] % max(1, len(names))))
                number = task * (1 << 32) + done
                done += 1
                yield pa.RecordBatch.from_arrays([first, second, pa.array(np.full(len(head), number)), keys], schema=schema)

    return run


def _joined(cells: list[tuple], plan: list[tuple[int, int, int]]):
    """A map over lists sorted by chunk: the sequences of each cell in each chunk. ``plan`` has the shift and the two binding columns of each piece."""
    schema = pa.schema([("cell", pa.int64()), ("n", pa.int64())])

    def count(lists: dict[tuple, np.ndarray]) -> Iterator[tuple[int, int]]:
        for k, cell in enumerate(cells):
            keys = None
            parts = sorted(((lists.get((cell[a], cell[b])), shift) for shift, a, b in plan), key=lambda p: -1 if p[0] is None else len(p[0]))
            for post, shift in parts:  # the shortest list first
                if post is None:
                    keys = None
                    break
                if keys is None:
                    keys = post - shift
                else:
                    at = np.searchsorted(post, keys + shift)
                    keys = keys[post[np.minimum(at, len(post) - 1)] == keys + shift]
                if not len(keys):
                    break
            if keys is not None and len(keys):
                own = keys >> SHIFT
                yield k, int((own[1:] != own[:-1]).sum()) + 1

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(len(cells), dtype=np.int64)
        held: dict[tuple, np.ndarray] = {}
        last = None
        for batch in it:
            chunk, xs, ys = (batch.column(c).to_pylist() for c in ("chunk", "x", "y"))
            keys = batch.column("keys")
            ends, flat = keys.offsets.to_numpy(), keys.values.to_numpy()
            for i, (c, x, y) in enumerate(zip(chunk, xs, ys, strict=True)):
                if c != last and held:
                    for k, n in count(held):
                        total[k] += n
                    held = {}
                last = c
                held[x, y] = flat[ends[i] : ends[i + 1]].copy()
        for k, n in count(held):
            total[k] += n
        found = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(found), pa.array(total[found])], schema=schema)

    return run


class PackedIndex:
    """A packed bigram index at a path; verifies candidate cells as an index store does."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path, self.schema = spark, path, None

    def _table(self) -> DataFrame:
        """All lists; the schema is read from the files once."""
        df = (self.spark.read if self.schema is None else self.spark.read.schema(self.schema)).parquet(self.path)
        self.schema = df.schema
        return df

    @classmethod
    def build(cls, seqs: DataFrame, path: str, chunk: int = CHUNK) -> PackedIndex:
        """One pass over the sequences, without a shuffle: each task orders the lists of its chunks by bigram."""
        kind = seqs.schema["syms"].dataType.elementType
        schema = T.StructType([T.StructField("x", kind), T.StructField("y", kind), T.StructField("chunk", T.LongType()), T.StructField("keys", T.ArrayType(T.LongType()))])
        rows = seqs.select("syms").mapInArrow(_blocks(to_arrow_type(kind), chunk), schema)
        rows.sortWithinPartitions("x", "y", "chunk").write.mode("overwrite").option("parquet.block.size", 4 << 20).option("compression", "zstd").parquet(path)
        return cls(seqs.sparkSession, path)

    def lists(self, grams: list[tuple]) -> DataFrame:
        """(x, y, chunk, keys) of given bigrams, and of others of the same symbols if these are few: pages without the symbols are passed over."""
        df = self._table()
        symbols = [sorted({g[k] for g in grams}, key=str) for k in (0, 1)]
        if max(map(len, symbols)) <= NAMED and len(symbols[0]) * len(symbols[1]) <= 4 * len(grams):
            return df.where(F.col("x").isin(symbols[0]) & F.col("y").isin(symbols[1]))
        held = self.spark.createDataFrame(grams, T.StructType([T.StructField("x", df.schema["x"].dataType), T.StructField("y", df.schema["y"].dataType)]))
        if len(symbols[0]) <= NAMED:
            df = df.where(F.col("x").isin(symbols[0]))
        return df.join(F.broadcast(held), ["x", "y"], "left_semi")

    def counts(self, cands: DataFrame, t: PatternTemplate, n: int) -> DataFrame:
        """(bindings, value) of the candidates by joining packed lists: a local table, as the candidates are at most ``CELLS``."""
        if len(t) < 2:
            raise ValueError("a list has at least two positions")
        if n > CELLS:
            raise ValueError(f"a packed index counts up to {CELLS} cells; scan for more")
        columns = [cands.schema[c] for c in t.columns]
        cells = sorted({tuple(r) for r in cands.select(*t.columns).collect()}, key=str)
        schema = T.StructType([*columns, T.StructField("value", T.LongType())])
        if not cells:
            return self.spark.createDataFrame([], schema)
        plan = [(shift, *(t.distinct.index(v) for v in piece.variables)) for piece, shift in t.bigram_plan()]
        grams = sorted({(c[a], c[b]) for c in cells for _, a, b in plan}, key=str)
        by_chunk = self.lists(grams).repartition("chunk").sortWithinPartitions("chunk")
        total: dict[int, int] = {}
        for r in by_chunk.mapInArrow(_joined(cells, plan), "cell long, n long").collect():  # at most the candidates, from each task
            total[r.cell] = total.get(r.cell, 0) + r.n
        return self.spark.createDataFrame([(*cells[k], v) for k, v in total.items()], schema)
