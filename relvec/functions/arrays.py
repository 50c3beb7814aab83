"""Arrow vector columns as NumPy matrices and back."""

from __future__ import annotations

import json
import struct

import numpy as np
import pyarrow as pa


def matrix(col: pa.Array, dtype=np.float32) -> np.ndarray:
    """A list<float> or packed binary column as [n, d], without a copy where it can be."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    n = len(col)
    if n == 0:
        return np.zeros((0, 0), dtype)
    if pa.types.is_binary(col.type) or pa.types.is_large_binary(col.type):
        return np.stack([np.frombuffer(v.as_buffer(), "<f4") for v in col]).astype(dtype, copy=False)
    return np.asarray(col.flatten()).reshape(n, -1).astype(dtype, copy=False)


def wide(pos: pa.Array, val: pa.Array, dim: int, dtype=np.float32) -> np.ndarray:
    """Sparse rows (lists of positions and of values) as [n, dim]."""
    out = np.zeros((len(pos), dim), dtype)
    out[np.repeat(np.arange(len(pos)), np.asarray(pos.value_lengths())), np.asarray(pos.flatten())] = np.asarray(val.flatten())
    return out


def lists(values: np.ndarray, lengths: np.ndarray, kind: pa.DataType) -> pa.Array:
    """A list column from flat values and row lengths."""
    offs = np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offs), pa.array(values, kind))


def dump(meta: dict, **arrays: np.ndarray) -> bytes:
    """One self-describing binary: a JSON header, then each array's bytes."""
    body, spec = [], []
    for name, a in arrays.items():
        a = np.ascontiguousarray(a)
        spec.append([name, a.dtype.str, list(a.shape)])
        body.append(a.tobytes())
    head = json.dumps({"meta": meta, "arrays": spec}, separators=(",", ":")).encode()
    return struct.pack("<I", len(head)) + head + b"".join(body)


def load(payload: bytes) -> tuple[dict, dict[str, np.ndarray]]:
    (n,) = struct.unpack_from("<I", payload)
    head = json.loads(bytes(payload[4 : 4 + n]))
    at, out = 4 + n, {}
    for name, dtype, shape in head["arrays"]:
        count = int(np.prod(shape)) if shape else 1
        out[name] = np.frombuffer(payload, dtype, count, at).reshape(shape)
        at += out[name].nbytes
    return head["meta"], out
