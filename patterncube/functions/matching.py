"""Matching of templates over whole Arrow batches of sequences, for long sequences and large scans.

The same answers as the row expressions of ``operators.windows``: contiguous matches
by equality ties, null symbols match nothing, patterns distinct inside a sequence.
A sequence may be of any length; a batch's symbols are compared as flat arrays.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from ..template import PatternTemplate


def flat(column: pa.Array) -> tuple[np.ndarray, pa.Array, np.ndarray, np.ndarray]:
    """(code of each symbol, -1 for null; the symbols by code; row of each symbol; place of each symbol in its row, from 0)."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    size = pc.fill_null(pc.list_value_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    values = column.flatten()
    if pa.types.is_integer(values.type) and not values.null_count and len(values) and (top := int(pc.max(values).as_py())) < 1 << 16 and int(pc.min(values).as_py()) >= 0:
        codes, names = values.to_numpy(zero_copy_only=False).astype(np.int64), pa.array(np.arange(top + 1), pa.int64()).cast(values.type)
    else:
        held = values.dictionary_encode()
        codes, names = pc.fill_null(held.indices, -1).to_numpy(zero_copy_only=False).astype(np.int64), held.dictionary
    row = np.repeat(np.arange(len(size)), size)
    place = np.arange(len(codes)) - np.repeat(np.cumsum(size) - size, size)
    return codes, names, row, place


def starts(codes: np.ndarray, row: np.ndarray, t: PatternTemplate, names: pa.Array) -> np.ndarray:
    """Where the template matches, in the flat array."""
    m = len(t)
    n = len(codes) - m + 1
    if n <= 0:
        return np.empty(0, dtype=np.int64)
    good = row[:n] == row[m - 1 :]
    for a, b in t.ties():
        good &= codes[a : a + n] == codes[b : b + n]
    if (codes < 0).any():
        for i in range(m):
            good &= codes[i : i + n] >= 0
    at = np.flatnonzero(good)
    for v, domain in t.domains:
        allowed = pc.is_in(names, pa.array(list(domain)).cast(names.type)).to_numpy(zero_copy_only=False)
        at = at[allowed[codes[at + t.first(v)]]] if len(allowed) else at[:0]
    if t.distinct_bindings:
        for i, v in enumerate(t.distinct):
            for w in t.distinct[:i]:
                at = at[codes[at + t.first(v)] != codes[at + t.first(w)]]
    return at


def distinct_patterns(column: pa.Array, t: PatternTemplate) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """(row, packed pattern, symbols by code) of each different pattern of each sequence; patterns count in base len(symbols)."""
    codes, names, row, _ = flat(column)
    at = starts(codes, row, t, names)
    base, d = max(1, len(names)), len(t.distinct)
    if base**d * (len(column) + 1) >= 1 << 62:
        raise OverflowError("too many symbols in a batch for packed patterns; use the row expressions")
    key = np.zeros(len(at), dtype=np.int64)
    for v in t.distinct:
        key = key * base + codes[at + t.first(v)]
    both = np.unique(row[at] * base**d + key)
    return both // base**d, both % base**d, names


def unpacked(key: np.ndarray, names: pa.Array, d: int) -> list[pa.Array]:
    """The binding columns of packed patterns."""
    base, out = max(1, len(names)), []
    for _ in range(d):
        out.append(names.take(pa.array(key % base)))
        key = key // base
    return out[::-1]


def batches_of(it: Iterator[pa.RecordBatch], symbols: int) -> Iterator[pa.Table]:
    """Incoming batches joined until they hold so many symbols."""
    held, size = [], 0
    for batch in it:
        held.append(batch)
        size += len(batch.column("syms").flatten())
        if size >= symbols:
            yield pa.Table.from_batches(held)
            held, size = [], 0
    if held:
        yield pa.Table.from_batches(held)


def partial_cells(t: PatternTemplate, symbol_type: pa.DataType, with_u: bool, symbols: int = 1 << 20):
    """A map over batches of (u, syms): bindings, hits and, if asked for, the largest hash, of each batch's cells."""
    fields = [(c, symbol_type) for c in t.columns] + [("k", pa.int64())] + ([("u_max", pa.float64())] if with_u else [])
    schema = pa.schema(fields)

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in batches_of(it, symbols):
            row, key, names = distinct_patterns(table.column("syms"), t)
            if not len(key):
                continue
            cell, back, k = np.unique(key, return_inverse=True, return_counts=True)
            out = [c.cast(symbol_type) for c in unpacked(cell, names, len(t.distinct))] + [pa.array(k.astype(np.int64))]
            if with_u:
                top = np.zeros(len(cell))
                np.maximum.at(top, back, table.column("u").to_numpy()[row])
                out.append(pa.array(top))
            yield pa.RecordBatch.from_arrays(out, schema=schema)

    return run
