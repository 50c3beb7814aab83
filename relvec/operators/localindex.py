"""Local index types: what one segment of a cell becomes, and how it is searched.

An index type is a pair of functions registered by name: fit(ids, x, metric, params) -> bytes and
search(payload, q, k, params) -> (ids, distances, vectors scanned), the last two shaped [queries, k] and padded with
id -1 and distance inf. Engine code passes names and parameters through and knows nothing else about a type.

FLAT          raw 32-bit vectors, exact
IVF_FLAT      local centroids and lists (lists, probes)
SQ8           8 bits a dimension, per-dimension range
RBQ1..RBQ8    rotated bit quantiser: sign or odd-grid codes of b bits of the rotated residual from the segment's centroid
HNSW          a graph over raw vectors (m, ef_build, ef)
HNSW_SQ       a graph over 8-bit vectors (m = 32)
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np

from relvec.functions import arrays, distance
from relvec.operators.graph import Graph

#: A graph keeps raw vectors, links and wide temporary blocks; segments above this are refused rather than risk memory.
MAX_GRAPH_ROWS = 50_000


@dataclass(frozen=True)
class CellIndex:
    fit: Callable[..., bytes]
    search: Callable[..., tuple[np.ndarray, np.ndarray, int]]


REGISTRY: dict[str, CellIndex] = {}


def register(name: str, fit: Callable, search: Callable) -> None:
    REGISTRY[name.upper()] = CellIndex(fit, search)


def get(name: str) -> CellIndex:
    try:
        return REGISTRY[name.upper()]
    except KeyError:
        raise ValueError(f"index type {name!r} is none of {sorted(REGISTRY)}") from None


def fit(name: str, ids: np.ndarray, x: np.ndarray, metric: str = "l2", **params) -> bytes:
    """Rows are put in order of id first, so that the payload depends on the rows alone."""
    order = np.argsort(ids, kind="stable")
    return get(name).fit(np.asarray(ids, np.int64)[order], np.asarray(x, np.float32)[order], distance.check(metric), name=name.upper(), **params)


def search(payload: bytes, q: np.ndarray, k: int, **params) -> tuple[np.ndarray, np.ndarray, int]:
    meta, data = arrays.load(payload)
    return get(meta["type"]).search(meta, data, np.asarray(q, np.float64), k, **params)


def search_side_by_side(payloads: list[bytes], q: np.ndarray, k: int, **params) -> tuple[np.ndarray, np.ndarray, int]:
    """The k best over several payloads of one cell, as from searching each and merging by (distance, id). Raw vectors are
    searched as one block and estimates from codes are ranked once; other types are searched one by one."""
    if len(payloads) == 1:
        return search(payloads[0], q, k, **params)
    loaded, q = [arrays.load(p) for p in payloads], np.asarray(q, np.float64)
    meta, n = loaded[0][0], sum(len(data["ids"]) for _, data in loaded)
    if meta["type"] in ("FLAT", "SQ8"):
        x = [data["x"] if "x" in data else data["codes"].astype(np.float32) * data["step"] + data["low"] for _, data in loaded]
        return _flat_search(meta, {"ids": np.concatenate([data["ids"] for _, data in loaded]), "x": np.concatenate(x)}, q, k)
    if meta["type"].startswith("RBQ"):
        return _rbq_ranked(loaded, q, k)
    i, d, work = zip(*[get(m["type"]).search(m, data, q, k, **params) for m, data in loaded], strict=True)
    i, d = np.concatenate(i, 1), np.concatenate(d, 1)
    order = np.lexsort((i, d, i < 0), axis=1)[:, :k]
    return np.take_along_axis(i, order, 1), np.take_along_axis(d, order, 1), sum(work)


def within(payload: bytes, q: np.ndarray, radius: float, **params) -> tuple[np.ndarray, np.ndarray, np.ndarray, int]:
    """(query row, id, distance) of every hit within the radius, and the distances computed. Raw vectors are compared
    block by block and only hits are kept; other types rank all their rows by their own estimates first."""
    meta, data = arrays.load(payload)
    q = np.asarray(q, np.float64)
    if meta["type"] != "FLAT":
        hit, d, work = get(meta["type"]).search(meta, data, q, max(1, len(data["ids"])), **params)
        row, col = np.nonzero((hit >= 0) & (d <= radius))
        return row, hit[row, col], d[row, col], work
    rows, cols, dists = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0)]
    for a in range(0, len(q), 1024):
        for c in range(0, len(data["ids"]), 8192):
            x = data["x"][c : c + 8192]
            i, j = np.nonzero(distance.block(q[a : a + 1024], x, meta["metric"]) <= radius + 1e-6)
            for s in range(0, len(i), 65_536):
                ii, jj = i[s : s + 65_536], j[s : s + 65_536]
                d = np.round(distance.rows(q[a + ii], x[jj][:, None], meta["metric"])[:, 0], 12)
                ok = d <= radius
                rows.append(a + ii[ok]), cols.append(c + jj[ok]), dists.append(d[ok])
    return np.concatenate(rows), data["ids"][np.concatenate(cols)], np.concatenate(dists), len(q) * len(data["ids"])


def _pad(ids: np.ndarray, d: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    if d.shape[1] >= k:
        return ids[:, :k], d[:, :k]
    more = k - d.shape[1]
    return np.pad(ids, ((0, 0), (0, more)), constant_values=-1), np.pad(d, ((0, 0), (0, more)), constant_values=np.inf)


def _best(ids: np.ndarray, d: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k best of full rows of estimates to twelve decimals, ties by id. Only those that may be among them are rounded and sorted."""
    if d.shape[1] > k:
        edge = np.partition(d, k - 1, axis=1)[:, k - 1 : k]
        i, j = np.nonzero(~(d > edge + 2e-12))
        far = np.round(d[i, j], 12)
        order = np.lexsort((ids[j], far, i))
        i, j, far = i[order], j[order], far[order]
        few = np.arange(len(i)) - np.searchsorted(i, i) < k
        return ids[j[few]].reshape(-1, k), far[few].reshape(-1, k)
    d = np.round(d, 12)
    all_ids = np.broadcast_to(ids, d.shape)
    order = np.lexsort((all_ids, d), axis=1)[:, :k]
    return _pad(np.take_along_axis(all_ids, order, 1), np.take_along_axis(d, order, 1), k)


# FLAT


def _flat_fit(ids, x, metric, name, **_):
    return arrays.dump({"type": name, "metric": metric}, ids=ids, x=x)


def _flat_search(meta, data, q, k, **_):
    i, d = distance.nearest(q, data["x"], k, meta["metric"], data["ids"])
    return *_pad(data["ids"][i], d, k), len(q) * len(data["ids"])


# IVF_FLAT


def _ivf_fit(ids, x, metric, name, lists: int | None = None, iters: int = 6, **_):
    from relvec.operators.codebook import lloyd_numpy

    k = min(len(ids), lists or max(1, round(len(ids) ** 0.5)))
    c = lloyd_numpy(x.astype(np.float64), k, metric, iters)
    own = distance.block(x, c, metric).argmin(1)
    order = np.argsort(own, kind="stable")
    offs = np.concatenate([[0], np.cumsum(np.bincount(own, minlength=k))]).astype(np.int64)
    return arrays.dump({"type": name, "metric": metric}, ids=ids[order], x=x[order], centers=c.astype(np.float32), offs=offs)


def _ivf_search(meta, data, q, k, probes: int = 10, **_):
    metric, offs = meta["metric"], data["offs"]
    p = min(probes, len(data["centers"]))
    lists, _ = distance.nearest(q, data["centers"], p, metric)
    out_i, out_d, work = np.full((len(q), k), -1), np.full((len(q), k), np.inf), len(q) * len(data["centers"])
    for l in np.unique(lists):
        rows = np.flatnonzero((lists == l).any(1))
        a, b = offs[l], offs[l + 1]
        if a == b:
            continue
        i, d = distance.nearest(q[rows], data["x"][a:b], k, metric, data["ids"][a:b])
        work += len(rows) * int(b - a)
        i, d = np.concatenate([out_i[rows], data["ids"][a:b][i]], 1), np.concatenate([out_d[rows], d], 1)
        order = np.lexsort((i, d), axis=1)[:, :k]
        out_i[rows], out_d[rows] = np.take_along_axis(i, order, 1), np.take_along_axis(d, order, 1)
    return out_i, out_d, work


# SQ8


def _sq_codes(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    low = x.min(0) if len(x) else np.zeros(x.shape[1], np.float32)
    step = np.maximum((x.max(0) - low) / 255 if len(x) else 1.0, 1e-12).astype(np.float32)
    return np.clip(np.rint((x - low) / step), 0, 255).astype(np.uint8), low.astype(np.float32), step


def _sq_fit(ids, x, metric, name, **_):
    codes, low, step = _sq_codes(x)
    return arrays.dump({"type": name, "metric": metric}, ids=ids, codes=codes, low=low, step=step)


def _sq_search(meta, data, q, k, **_):
    x = data["codes"].astype(np.float32) * data["step"] + data["low"]
    i, d = distance.nearest(q, x, k, meta["metric"], data["ids"])
    return *_pad(data["ids"][i], d, k), len(q) * len(data["ids"])


# RBQ


def signs(dim: int, seed: int) -> np.ndarray:
    """+1/-1 by a hash of the position that SQL can state too: bit_count(position * 2654435761 + seed) is even or odd."""
    h = (np.arange(dim, dtype=np.uint64) * np.uint64(2654435761) + np.uint64(seed)) & np.uint64(0xFFFFFFFF)
    return 1.0 - 2.0 * (np.array([int(v).bit_count() for v in h]) % 2)


def rotate(x: np.ndarray, seed: int = 0, rotation: str = "hadamard") -> np.ndarray:
    """An orthogonal map: random signs, then the normalised Hadamard transform, zero padded to a power of two; or dense QR."""
    x = np.asarray(x, np.float64)
    n, d = x.shape
    if rotation == "qr":
        p, r = np.linalg.qr(np.random.default_rng(seed).standard_normal((d, d)))
        return x @ (p * np.sign(np.diag(r))).T
    full = 1 << max(0, (d - 1).bit_length())
    y = np.zeros((n, full))
    y[:, :d] = x * signs(d, seed)
    h = 1
    while h < full:
        y = y.reshape(n, full // (2 * h), 2, h)
        y = np.stack([y[:, :, 0] + y[:, :, 1], y[:, :, 0] - y[:, :, 1]], axis=2)
        h *= 2
        y = y.reshape(n, full)
    return y / np.sqrt(full)


def grid_codes(o: np.ndarray, bits: int, tries: int = 24) -> tuple[np.ndarray, np.ndarray]:
    """Unsigned b-bit codes u of unit rows o, standing for u - (2^b - 1) / 2, at the scale of best cosine; and <x, o>/|x|."""
    if bits == 1:
        u = (o >= 0).astype(np.uint8)
        x = u - 0.5
        return u, (x * o).sum(1) / np.maximum(np.linalg.norm(x, axis=1), 1e-300)
    half = (1 << bits) / 2
    top = np.abs(o).max(1, keepdims=True)
    best_u, best_c = None, np.full(len(o), -1.0)
    for f in np.linspace(0.3, 1.0, tries) if bits > 2 else np.linspace(0.15, 1.0, tries):
        scale = half / np.maximum(top * f, 1e-300)
        u = np.clip(np.floor(o * scale) + half, 0, 2 * half - 1)
        x = u - (half - 0.5)
        c = (x * o).sum(1) / np.linalg.norm(x, axis=1)
        better = c > best_c
        best_u = u if best_u is None else np.where(better[:, None], u, best_u)
        best_c = np.where(better, c, best_c)
    return best_u.astype(np.uint8), best_c


def pack_bits(u: np.ndarray, bits: int) -> np.ndarray:
    planes = (u[:, :, None] >> np.arange(bits, dtype=np.uint8)) & 1
    return np.packbits(planes.reshape(len(u), -1), axis=1)


def unpack_bits(packed: np.ndarray, dim: int, bits: int) -> np.ndarray:
    planes = np.unpackbits(packed, axis=1)[:, : dim * bits].reshape(len(packed), dim, bits)
    return (planes << np.arange(bits, dtype=np.uint8)).sum(2, dtype=np.uint8)


def _rbq_fit(ids, x, metric, name, seed: int = 0, rotation: str = "hadamard", center: np.ndarray | None = None, **_):
    bits = int(name[3:])
    x = x.astype(np.float64)
    if metric == "cosine":
        x = x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300)
    c = x.mean(0) if center is None else np.asarray(center, np.float64)
    c = c.astype(np.float32).astype(np.float64)
    res = x - c
    r = np.linalg.norm(res, axis=1)
    o = rotate(res / np.maximum(r, 1e-300)[:, None], seed, rotation)
    u, _ = grid_codes(o, bits)
    grid = u - ((1 << bits) - 1) / 2
    align = (grid * o).sum(1)
    factors = np.stack([r, np.where(np.abs(align) > 1e-12, align, 1.0)], axis=1).astype(np.float32)
    return arrays.dump({"type": name, "metric": metric, "bits": bits, "dim": int(o.shape[1]), "seed": seed, "rotation": rotation}, ids=ids, center=c.astype(np.float32), codes=pack_bits(u, bits), factors=factors)


def rbq_estimates(meta: dict, data: dict, q: np.ndarray) -> np.ndarray:
    """Distances of all queries to all vectors, from codes alone."""
    return _rbq_decoded(meta, data)(q, None)


def _rbq_decoded(meta: dict, data: dict):
    """(queries, queries rotated or None) -> estimates; codes are unpacked once for all blocks of queries. The rotation is
    linear: beside several centres, queries are rotated once and each centre's own rotation is taken off."""
    metric, bits = meta["metric"], meta["bits"]
    c = data["center"].astype(np.float64)
    grid = (unpack_bits(data["codes"], meta["dim"], bits).astype(np.float64) - ((1 << bits) - 1) / 2).T
    r, align = data["factors"][:, 0].astype(np.float64), data["factors"][:, 1].astype(np.float64)
    turned = rotate(c[None], meta["seed"], meta["rotation"])

    def estimates(q: np.ndarray, rq: np.ndarray | None) -> np.ndarray:
        if metric == "cosine":
            q = q / np.maximum(np.linalg.norm(q, axis=1, keepdims=True), 1e-300)
        res = q - c
        if rq is None:
            rq = rotate(res if metric == "l2" else q, meta["seed"], meta["rotation"])
        elif metric == "l2":
            rq = rq - turned
        cross = (rq @ grid) / align
        if metric == "l2":
            return np.sqrt(np.maximum(r * r + (res * res).sum(1)[:, None] - 2 * r * cross, 0))
        ip = (q @ c)[:, None] + r * cross
        return -ip if metric == "ip" else 1 - ip

    return estimates


#: Bytes of a block of estimates, which bounds the queries ranked at a time.
RANKED_BYTES = 2 << 20


def _rbq_ranked(loaded: list[tuple[dict, dict]], q: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, int]:
    parts, meta = [_rbq_decoded(m, data) for m, data in loaded], loaded[0][0]
    ids = np.concatenate([data["ids"] for _, data in loaded])
    same = all(m["seed"] == meta["seed"] and m["rotation"] == meta["rotation"] for m, _ in loaded) and len(loaded) > 1
    out_i, out_d = np.full((len(q), k), -1), np.full((len(q), k), np.inf)
    step = max(1, min(512, RANKED_BYTES // (8 * max(1, len(ids)))))
    for a in range(0, len(q) if len(ids) else 0, step):
        qq = q[a : a + step]
        unit = qq / np.maximum(np.linalg.norm(qq, axis=1, keepdims=True), 1e-300) if meta["metric"] == "cosine" else qq
        rq = rotate(unit, meta["seed"], meta["rotation"]) if same else None
        out_i[a : a + step], out_d[a : a + step] = _best(ids, np.concatenate([f(qq, rq) for f in parts], 1), k)
    return out_i, out_d, len(q) * len(ids)


def _rbq_search(meta, data, q, k, **_):
    return _rbq_ranked([(meta, data)], q, k)


# HNSW, HNSW_SQ


def _graph_fit(ids, x, metric, name, m: int | None = None, ef_build: int = 64, **_):
    if len(ids) > MAX_GRAPH_ROWS:
        raise MemoryError(f"a graph over {len(ids)} rows needs unbounded build memory; cap segments at {MAX_GRAPH_ROWS}")
    m = m or (32 if name == "HNSW_SQ" else 16)
    extra = {}
    if name == "HNSW_SQ":
        codes, low, step = _sq_codes(x)
        extra = {"codes": codes, "low": low, "step": step}
        x = codes.astype(np.float32) * step + low
    g = Graph.build(x, metric, m, ef_build)
    for i, (nodes, links) in enumerate(g.layers):
        extra[f"nodes{i}"], extra[f"links{i}"] = nodes.astype(np.int32), links.astype(np.int32)
    if name == "HNSW":
        extra["x"] = x
    return arrays.dump({"type": name, "metric": metric, "layers": len(g.layers)}, ids=ids, **extra)


def _graph_search(meta, data, q, k, ef: int = 64, **_):
    x = data["x"] if "x" in data else data["codes"].astype(np.float32) * data["step"] + data["low"]
    layers = [(data[f"nodes{i}"].astype(np.int64), data[f"links{i}"].astype(np.int64)) for i in range(meta["layers"])]
    if not len(x):
        return np.full((len(q), k), -1), np.full((len(q), k), np.inf), 0
    i, d, work = Graph(x.astype(np.float64), meta["metric"], layers).search(q, k, max(ef, k))
    return *_pad(data["ids"][i], d, k), work


register("FLAT", _flat_fit, _flat_search)
register("IVF_FLAT", _ivf_fit, _ivf_search)
register("SQ8", _sq_fit, _sq_search)
for _b in range(1, 9):
    register(f"RBQ{_b}", _rbq_fit, _rbq_search)
register("HNSW", _graph_fit, _graph_search)
register("HNSW_SQ", _graph_fit, _graph_search)


def factor_bytes(name: str, dim: int) -> float:
    """Closed form of the bytes a vector takes, ids included, headers and per-segment constants not."""
    name = name.upper()
    if name in ("FLAT", "IVF_FLAT"):
        return 4 * dim + 8
    if name == "SQ8":
        return dim + 8
    if name.startswith("RBQ"):
        full = 1 << max(0, (dim - 1).bit_length())
        return -(-int(name[3:]) * full // 8) + 8 + 8
    raise ValueError(name)
