"""A layered navigable graph in flat arrays, searched for whole blocks of queries in lock step.

Layers hold geometrically fewer nodes. Links are the nearest nodes thinned so that a link is kept only if no kept link is
nearer to its end than the node itself, filled up to m, and made two-way. Blocks of exact neighbours replace one-by-one
insertion: a build needs no insertion order and gives the same graph every time.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from relvec.functions import distance


@dataclass
class Graph:
    x: np.ndarray
    metric: str
    layers: list[tuple[np.ndarray, np.ndarray]]  # (node numbers, links as row numbers within the layer, -1 for none)

    @staticmethod
    def build(x: np.ndarray, metric: str = "l2", m: int = 16, ef_build: int = 64, seed: int = 1) -> Graph:
        x = np.asarray(x, np.float64)
        rng = np.random.default_rng(seed)
        level = np.floor(-np.log(rng.random(len(x))) / np.log(max(m, 2))).astype(int)
        layers, at = [], 0
        while True:
            nodes = np.flatnonzero(level >= at)
            if not len(nodes) or (at and len(nodes) <= 1):
                break
            layers.append((nodes, _links(x[nodes], metric, m * 2 if at == 0 else m, ef_build)))
            if len(nodes) <= m:
                break
            at += 1
        return Graph(x, metric, layers)

    def search(self, q: np.ndarray, k: int, ef: int, tile: int = 256) -> tuple[np.ndarray, np.ndarray, int]:
        """(row numbers, distances, distances computed) of about the k nearest rows of each query."""
        n = len(self.x)
        k = min(k, n)
        out_i, out_d, work = np.zeros((len(q), k), np.int64), np.zeros((len(q), k)), 0
        for a in range(0, len(q), tile):
            qq = np.asarray(q[a : a + tile], np.float64)
            start = np.zeros(len(qq), np.int64)  # row within the layer
            for depth in range(len(self.layers) - 1, -1, -1):
                nodes, links = self.layers[depth]
                beam_i, beam_d, w = self._beam(qq, nodes, links, start, max(ef, k) if depth == 0 else 1)
                work += w
                if depth:
                    start = np.searchsorted(self.layers[depth - 1][0], nodes[beam_i[:, 0]])
            rows = np.where(beam_i >= 0, nodes[np.maximum(beam_i, 0)], n)
            d = np.where(beam_i >= 0, np.round(beam_d, 12), np.inf)
            short = (rows[:, : max(ef, k)] < n).sum(1) < k
            if short.any():  # a disconnected part: such queries are scanned
                i2, d2 = distance.nearest(qq[short], self.x, k, self.metric)
                work += int(short.sum()) * n
            order = np.lexsort((rows, d), axis=1)[:, :k]
            out_i[a : a + tile], out_d[a : a + tile] = np.take_along_axis(rows, order, 1), np.take_along_axis(d, order, 1)
            if short.any():
                at = a + np.flatnonzero(short)
                out_i[at], out_d[at] = i2, d2
        return out_i, out_d, work

    def _beam(self, q, nodes, links, start, ef):
        """Best-first search of one layer with a beam of ef, one step of every query at a time."""
        nq, n = len(q), len(nodes)
        ef = min(ef, n)
        beam_i, beam_d = np.full((nq, ef), -1), np.full((nq, ef), np.inf)
        done = np.ones((nq, ef), bool)
        seen = np.zeros((nq, n), bool)
        beam_i[:, 0], beam_d[:, 0], done[:, 0] = start, distance.rows(q, self.x[nodes[start]][:, None], self.metric)[:, 0], False
        seen[np.arange(nq), start] = True
        work, live = nq, np.arange(nq)
        while len(live):
            d = np.where(done[live], np.inf, beam_d[live])
            pick = d.argmin(1)
            open_ = np.isfinite(d[np.arange(len(live)), pick])
            live, pick = live[open_], pick[open_]
            if not len(live):
                break
            done[live, pick] = True
            near = links[beam_i[live, pick]]
            fresh = (near >= 0) & ~seen[live[:, None], np.maximum(near, 0)]
            r, c = np.nonzero(fresh)
            if not len(r):
                continue
            seen[live[r], near[r, c]] = True
            nd = np.full(near.shape, np.inf)
            nd[r, c] = distance.rows(q[live[r]], self.x[nodes[near[r, c]]][:, None], self.metric)[:, 0]
            work += len(r)
            i = np.concatenate([beam_i[live], np.where(fresh, near, -1)], 1)
            dd = np.concatenate([beam_d[live], nd], 1)
            f = np.concatenate([done[live], ~fresh], 1)
            order = np.argsort(dd, axis=1, kind="stable")[:, :ef]
            beam_i[live], beam_d[live], done[live] = np.take_along_axis(i, order, 1), np.take_along_axis(dd, order, 1), np.take_along_axis(f, order, 1)
        return beam_i, beam_d, work


def _links(x: np.ndarray, metric: str, m: int, ef_build: int) -> np.ndarray:
    n = len(x)
    want = min(n - 1, max(m, ef_build))
    links = np.full((n, m), -1)
    if want <= 0:
        return links
    lists: list[list[int]] = []
    # a few longer links, to the nearest of a thin sample, keep clusters connected
    thin = np.sort(np.random.default_rng(n).permutation(n)[: max(1, n // 16)])
    reach = 3 if n > 64 else 0
    for a in range(0, n, 1024):
        near, _ = distance.nearest(x[a : a + 1024], x, want + 1, metric)
        far = thin[distance.nearest(x[a : a + 1024], x[thin], min(len(thin), 8 * reach), metric)[0]] if reach else np.zeros((len(near), 0), np.int64)
        for i, row in enumerate(near, a):
            row = row[row != i][:want]
            between = distance.block(x[row], x[row], metric)
            own = distance.block(x[i : i + 1], x[row], metric)[0]
            kept: list[int] = []
            for j in range(len(row)):
                if len(kept) >= max(1, m // 2):
                    break
                if all(between[j, h] > own[j] for h in kept):
                    kept.append(j)
            rest = [j for j in range(len(row)) if j not in kept]
            own_links = [int(row[j]) for j in [*kept, *rest][: max(1, m // 2)]]
            # spread over the sample's neighbours, not its very nearest alone
            lists.append([*own_links, *[int(v) for v in far[i - a][::8][:reach] if v != i and v not in own_links]])
    back: list[list[int]] = [[] for _ in range(n)]
    for i, l in enumerate(lists):
        for j in l:
            back[j].append(i)
    for i in range(n):
        both = list(dict.fromkeys([*lists[i], *back[i]]))[:m]
        links[i, : len(both)] = both
    return links
