"""Vectorised text kernels on Arrow columns, shared by the operators of this folder.

A word is a run of characters between white space; its normal form is lower case with
punctuation stripped at both ends. Null text counts as the empty text everywhere.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from relvec import session

PUNCT = ".,;:!?|\"'%$#&*()[]{}=-<>/\\_`~^+@…«»“”‘’¿¡"
_P = np.uint64(0x9E3779B97F4A7C15)
_MUL = np.uint64(0x100000001B3)


def tidy(run):
    """Wrap a batch function so that its worker, which Spark keeps for later tasks, gives freed memory back when it ends."""

    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            try:
                ctypes.CDLL(None).malloc_trim(0)
            except AttributeError:  # another C library
                pass

    return wrapped


def map_arrow(df: DataFrame, run, schema) -> DataFrame:
    """mapInArrow with the package shipped and memory given back."""
    return session.map_arrow(df, tidy(run), schema)


def text_column(batch: pa.RecordBatch, name: str) -> pa.Array:
    col = batch.column(name)
    if pa.types.is_null(col.type):
        col = col.cast(pa.string())
    return pc.fill_null(col, "")


def pieces(batch: pa.RecordBatch, name: str, max_bytes: int = 2 << 20) -> Iterator[pa.RecordBatch]:
    """Cut a batch into runs of rows of about max_bytes of text, so that memory stays bounded."""
    if batch.num_rows == 0:
        return
    col = text_column(batch, name)
    ends = np.cumsum(np.asarray(pc.binary_length(col)), dtype=np.int64)
    at = 0
    while at < batch.num_rows:
        before = ends[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(ends, before + max_bytes, side="right")))
        yield batch.slice(at, to - at)
        at = to


def mix(h: np.ndarray) -> np.ndarray:
    """splitmix64 finaliser."""
    h = h.astype(np.uint64, copy=True)
    h ^= h >> np.uint64(30)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


def byte_matrix(strings: pa.Array, width: int, from_end: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """The first (or last, reversed) width UTF-8 bytes of every string, zero padded, and byte lengths."""
    strings = strings.cast(pa.large_binary())
    n = len(strings)
    lengths = np.asarray(pc.binary_length(strings)).astype(np.int64)
    offs = np.frombuffer(strings.buffers()[1], dtype=np.int64)[strings.offset : strings.offset + n + 1]
    buf = strings.buffers()[2]
    data = np.frombuffer(buf, dtype=np.uint8) if buf is not None and buf.size else np.zeros(1, np.uint8)
    steps = np.arange(width)
    idx = (offs[1:, None] - 1 - steps) if from_end else (offs[:-1, None] + steps)
    out = data[np.clip(idx, 0, len(data) - 1)]
    out[steps >= lengths[:, None]] = 0
    return out, lengths


def rolling(matrix: np.ndarray, lengths: np.ndarray, cuts: tuple[int, ...]) -> dict[int, np.ndarray]:
    """Polynomial hashes of the first k bytes for each k in cuts; strings shorter than k give the whole."""
    h = np.zeros(len(matrix), np.uint64)
    out = {}
    for i in range(max(cuts)):
        live = lengths > i
        h = np.where(live, (h + matrix[:, i].astype(np.uint64) + np.uint64(1)) * _MUL, h)
        if i + 1 in cuts:
            out[i + 1] = h.copy()
    return out


_CHUNK = 1 << 16
_BYTES = mix(np.arange(1, 257, dtype=np.uint64) * _P)


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[0] = 1
    return np.multiply.accumulate(out)


_BASE = int(_P)
_INVERSE = pow(_BASE, -1, 1 << 64)
_UP, _DOWN = _powers(_BASE, _CHUNK), _powers(_INVERSE, _CHUNK)


def word_hash(strings: pa.Array) -> np.ndarray:
    """A 64-bit hash of each string over all its bytes: differences of one running polynomial sum, divided by the power at
    the string's start. Done in chunks, so that a string of any length takes little memory."""
    strings = strings.cast(pa.large_binary())
    n = len(strings)
    offs = np.frombuffer(strings.buffers()[1], np.int64)[strings.offset : strings.offset + n + 1] if n else np.zeros(1, np.int64)
    rel = offs - offs[0]
    buf = strings.buffers()[2] if n else None
    data = np.frombuffer(buf, np.uint8)[offs[0] : offs[-1]] if buf is not None else np.zeros(0, np.uint8)
    sums = np.zeros(n + 1, np.uint64)
    total = np.uint64(0)
    chunks = len(data) // _CHUNK + 1
    scale, back = _powers(pow(_BASE, _CHUNK, 1 << 64), chunks), _powers(pow(_INVERSE, _CHUNK, 1 << 64), chunks)
    for c in range(chunks):
        part = data[c * _CHUNK : (c + 1) * _CHUNK]
        if not len(part):
            break
        run = np.cumsum(_BYTES[part] * _UP[: len(part)], dtype=np.uint64) * scale[c] + total
        lo, hi = np.searchsorted(rel, [c * _CHUNK + 1, c * _CHUNK + len(part) + 1])
        sums[lo:hi] = run[rel[lo:hi] - c * _CHUNK - 1]
        total = run[-1]
    start = rel[:-1]
    h = (sums[1:] - sums[:-1]) * _DOWN[start % _CHUNK] * back[start // _CHUNK]
    return mix(h ^ mix(np.diff(rel).astype(np.uint64)))


def words(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """Row offsets into the word sequence, a code for each word, and the distinct words as written."""
    lists = pc.utf8_split_whitespace(texts)
    offsets = np.asarray(lists.offsets).astype(np.int64)
    flat = lists.values
    base, stop = int(offsets[0]), int(offsets[-1])
    enc = flat.slice(base, stop - base).dictionary_encode()
    return offsets - base, np.asarray(enc.indices), enc.dictionary


def normal_form(strings: pa.Array) -> pa.Array:
    return pc.utf8_trim(pc.utf8_lower(strings), characters=PUNCT)
