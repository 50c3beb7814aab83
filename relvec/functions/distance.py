"""Distances as Spark columns (exact, JVM side) and as NumPy blocks (production).

Smaller is closer for every metric: l2, inner product as its negative, cosine as 1 - cos. Results are ordered by
(distance, id).
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

METRICS = ("l2", "ip", "cosine")
ORDER_KEY = ("dist", "id")


def doubles(v: Column | str) -> Column:
    return (F.col(v) if isinstance(v, str) else v).cast("array<double>")


def _fold(v: Column) -> Column:
    return F.aggregate(v, F.lit(0.0), lambda s, x: s + x)


def dot(a: Column | str, b: Column | str) -> Column:
    return _fold(F.zip_with(doubles(a), doubles(b), lambda x, y: x * y))


def norm(v: Column | str) -> Column:
    return F.sqrt(_fold(F.transform(doubles(v), lambda x: x * x)))


def unit(v: Column | str) -> Column:
    """v divided by its norm; a zero vector stays zero."""
    n = norm(v)
    return F.transform(doubles(v), lambda x: F.when(n > 0, x / n).otherwise(F.lit(0.0)))


def l2sq(a: Column | str, b: Column | str) -> Column:
    return _fold(F.zip_with(doubles(a), doubles(b), lambda x, y: (x - y) * (x - y)))


def l2(a: Column | str, b: Column | str) -> Column:
    return F.sqrt(l2sq(a, b))


def neg_ip(a: Column | str, b: Column | str) -> Column:
    return -dot(a, b)


def cosine(a: Column | str, b: Column | str) -> Column:
    return F.lit(1.0) - dot(a, b) / (norm(a) * norm(b))


def column(metric: str, a: Column | str, b: Column | str) -> Column:
    return {"l2": l2, "ip": neg_ip, "cosine": cosine}[check(metric)](a, b)


def check(metric: str) -> str:
    if metric not in METRICS:
        raise ValueError(f"metric {metric!r} is none of {METRICS}")
    return metric


def block(q: np.ndarray, x: np.ndarray, metric: str) -> np.ndarray:
    """All distances of two blocks by one matrix product, in double precision."""
    q, x = np.asarray(q, np.float64), np.asarray(x, np.float64)
    if metric == "l2":
        d = (q * q).sum(1)[:, None] + (x * x).sum(1)[None] - 2 * (q @ x.T)
        return np.sqrt(np.maximum(d, 0))
    if metric == "ip":
        return -(q @ x.T)
    nq, nx = np.linalg.norm(q, axis=1), np.linalg.norm(x, axis=1)
    return 1 - (q @ x.T) / np.maximum(nq[:, None] * nx[None], 1e-300)


def rows(q: np.ndarray, x: np.ndarray, metric: str) -> np.ndarray:
    """Distances of q[i] to x[i, j] by direct difference: no cancellation for near-equal vectors."""
    q, x = np.asarray(q, np.float64), np.asarray(x, np.float64)
    if metric == "l2":
        return np.sqrt(((x - q[:, None]) ** 2).sum(-1))
    ip = np.einsum("ij,ikj->ik", q, x)
    if metric == "ip":
        return -ip
    return 1 - ip / np.maximum(np.linalg.norm(q, axis=1)[:, None] * np.linalg.norm(x, axis=-1), 1e-300)


def pairs(q: np.ndarray, x: np.ndarray, i: np.ndarray, j: np.ndarray, metric: str, step: int = 8192) -> np.ndarray:
    """Distances of q[i] to x[j] by direct difference, to twelve decimals."""
    out = np.zeros(len(i))
    step = max(1, step * 64 // max(64, q.shape[1]))
    for a in range(0, len(i), step):
        out[a : a + step] = np.round(rows(q[i[a : a + step]], x[j[a : a + step]][:, None], metric)[:, 0], 12)
    return out


class Screen:
    """Bounds of distances from matrix products in single precision: `limit` turns a distance into the value that no pair
    within it passes, whatever was lost to rounding. Pairs that pass are measured by direct difference."""

    def __init__(self, q: np.ndarray, x: np.ndarray, metric: str):
        self.metric = metric
        nq, nx = (np.sqrt(np.einsum("ij,ij->i", a, a, dtype=np.float64)) for a in (q, x))
        top = [float(n[np.isfinite(n)].max(initial=0.0)) for n in (nq, nx)]
        small = min([float(n[n > 0].min(initial=1.0)) for n in (nq, nx)])
        kind = np.float32 if max(top) < 1e15 and small > 1e-10 else np.float64
        eps = (q.shape[1] + 8) * float(np.finfo(kind).eps)
        self.base, self.add = np.zeros(len(q)), None
        if metric == "cosine":
            q, x = (a / np.maximum(n, 1e-300)[:, None] for a, n in ((q, nq), (x, nx)))
            top, self.base = [1.0, 1.0], self.base - 1.0
        if metric == "l2":
            self.base, self.add, self.q = -nq * nq, (nx * nx).astype(kind), (-2.0 * np.asarray(q)).astype(kind)
            self.slack = eps * (top[0] + top[1]) ** 2 + 1e-11 * (1.0 + top[0] + top[1])
        else:
            self.q, self.slack = (-np.asarray(q)).astype(kind), eps * (1.0 + top[0] * top[1]) + 1e-11
        self.x = np.ascontiguousarray(x, kind)

    def limit(self, d: np.ndarray, a: int, side: int = 1) -> np.ndarray:
        """For the queries from a on. side -1: the value below which every pair is within the distance."""
        b = self.base[a : a + len(d)]
        return ((d * d if self.metric == "l2" else d) + b + side * self.slack).astype(self.x.dtype)

    def values(self, a: int, b: int, c: int, e: int, out: np.ndarray | None = None) -> np.ndarray:
        v = np.matmul(self.q[a:b], self.x[c:e].T, out=out)
        return v if self.add is None else np.add(v, self.add[c:e], out=v)


def nearest(q: np.ndarray, x: np.ndarray, k: int, metric: str, labels: np.ndarray | None = None, row_tile: int = 512, col_tile: int = 4096, bound: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """The k nearest rows of x for each q: (indices, distances), ties by label (by default the row number).

    Tiled over both sides with a running best, so that memory doesn't grow with either. Products in single precision
    leave out what is surely further than the kth so far; the rest is measured by direct difference, and distances equal
    to twelve decimals tie, however many they are. bound: a distance for each q beyond which nothing is wanted; rows
    with fewer than k within it are filled up with index -1 and distance inf."""
    q, x = np.asarray(q), np.asarray(x)
    k = min(k, len(x))
    labels = np.arange(len(x)) if labels is None else np.asarray(labels)
    out_i, out_d = np.full((len(q), k), -1), np.full((len(q), k), np.inf)
    if not k or not len(q):
        return out_i, out_d
    screen = Screen(q, x, metric)
    # tiles are written over one another: fresh ones of this size cost more in page faults than the products
    tile, far_off = np.empty(min(row_tile, len(q)) * min(col_tile, len(x)), screen.x.dtype), np.empty(min(row_tile, len(q)) * min(col_tile, len(x)), bool)
    for a in range(0, len(q), row_tile):
        qq, best_i, best_d = q[a : a + row_tile], out_i[a : a + row_tile], out_d[a : a + row_tile]
        worst = np.full(len(qq), np.inf) if bound is None else bound[a : a + row_tile].astype(float)
        for c in range(0, len(x), col_tile):
            shape = (len(qq), min(col_tile, len(x) - c))
            v, out = (t[: shape[0] * shape[1]].reshape(shape) for t in (tile, far_off))
            screen.values(a, a + len(qq), c, c + shape[1], v)
            edge = screen.limit(worst, a)
            if not c and k < v.shape[1] and not np.isfinite(edge).all():
                first = np.partition(v, k - 1, axis=1)[:, k - 1]
                edge = np.fmin(edge, first + v.dtype.type(2 * screen.slack))
            np.logical_not(np.greater(v, edge[:, None], out=out), out=out)
            i, j = np.divmod(np.flatnonzero(out), shape[1])
            if not len(i):
                continue
            d = pairs(qq, x, i, j + c, metric)
            # those met join the best so far, in the rows that met any
            own = np.unique(i)
            back = np.searchsorted(own, i)
            kept = np.nonzero(best_i[own] >= 0)
            row = np.concatenate([back, kept[0]])
            at = np.concatenate([j + c, best_i[own][kept]])
            far = np.concatenate([d, best_d[own][kept]])
            order = np.lexsort((labels[at], far, row))
            row, at, far = row[order], at[order], far[order]
            place = np.arange(len(row)) - np.searchsorted(row, row)
            few = place < k
            new_i, new_d = np.full((len(own), k), -1), np.full((len(own), k), np.inf)
            new_i[row[few], place[few]], new_d[row[few], place[few]] = at[few], far[few]
            best_i[own], best_d[own] = new_i, new_d
            worst[own] = np.fmin(worst[own], new_d[:, -1])
    return out_i if bound is not None else np.maximum(out_i, 0), out_d
