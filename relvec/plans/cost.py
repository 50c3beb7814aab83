"""Closed forms of cost: work, memory, network, overhead of segments, amortisation."""

from __future__ import annotations

import math


def per_query_work(n: int, k_cells: int, nprobe: int) -> float:
    """Distances a query computes with even cells."""
    return nprobe * n / k_cells


def work_reduction(k_cells: int, nprobe: int) -> float:
    return k_cells / nprobe


def routing_work(m: int, k_cells: int) -> float:
    """Distances to centroids for m vectors: the term that dominates CPU."""
    return float(m) * k_cells


def total_work(m: int, n: int, k_cells: int, nprobe: int) -> dict[str, float]:
    return {"route": routing_work(m + n, k_cells), "search": m * per_query_work(n, k_cells, nprobe), "brute_force": float(m) * n}


def segment_peak(cap: int, dim: int, bytes_per_value: float) -> float:
    """Memory of one segment, whatever the cell's size."""
    return cap * dim * bytes_per_value


def network(workers: int, k_cells: int, dim: int, m: int, nprobe: int, k: int = 10, n: int = 0, cap: int = 10_000) -> dict[str, float]:
    """Bytes moved: codebook to every worker, routed queries, results after the partial limit, index (none), and for
    comparison one exchange of the corpus."""
    return {
        "codebook": float(workers) * k_cells * dim * 4, "codebook_once": float(k_cells) * dim * 4, "queries": float(m) * nprobe * (dim * 4 + 12), "results": float(m) * nprobe * k * 24,
        "index": 0.0, "corpus_shuffle": float(n) * dim * 4,
    }


def fanout(shards: int, nprobe: int) -> dict[str, float]:
    return {"shards": float(min(nprobe, shards)), "naive": float(shards)}


def segment_overhead(index_type: str, n_cell: int, cap: int, k: int, lists: int = 0, probes: int = 0, dim: int = 0) -> dict[str, float]:
    """Extra operations per query and cell when a cell is cut into J segments."""
    j = max(1, math.ceil(n_cell / cap))
    out = {"segments": float(j), "merge": j * k * math.log2(max(2, k))}
    kind = index_type.upper()
    if kind == "IVF_FLAT":
        out["extra"] = (j - 1) * lists * dim
    elif kind.startswith("HNSW"):
        out["extra"] = max(0.0, j * math.log2(max(2, min(cap, n_cell))) - math.log2(max(2, n_cell)))
    else:
        out["extra"] = 0.0
    return out


def amortised(build: float, per_query: float, queries: int) -> float:
    """Cost of one query when an index serves so many."""
    return build / max(1, queries) + per_query


def advise(reuse: int, on_the_fly: float, build: float, prebuilt: float) -> dict[str, float | str]:
    """Pre-build or not, for a predicate that is searched `reuse` times; and the break-even count."""
    gain = on_the_fly - prebuilt
    even = math.inf if gain <= 0 else build / gain
    return {"mode": "prebuilt" if reuse > even else "on_the_fly", "break_even": even}
