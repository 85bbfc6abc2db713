"""Peeling baselines over listed cliques."""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.shared import keep
from . import cliques as cl


def _rounds(cliques: DataFrame, vertices: DataFrame, k: int, eps: float):
    """Yields (vertices, n, cliques) of each round until no clique is left."""
    if eps <= 0:
        raise ValueError("eps must be positive")
    left, vs = keep(cliques.select("members")), keep(vertices.select("v"))
    while (n := vs.count()) and (total := left.count()):
        yield vs, n, total
        d = vs.join(cl.degrees(left), "v", "left").withColumn("cdeg", F.coalesce("cdeg", F.lit(0)))
        vs = keep(d.where(F.col("cdeg") >= k * (1 + eps) * total / n).select("v"))
        left = keep(cl.inside(left, vs))


def peel_batch(cliques: DataFrame, vertices: DataFrame, k: int, eps: float = 0.1) -> DataFrame:
    """(round, n, cliques, density): each round drops all vertices in fewer than k(1+eps) * density cliques."""
    rows = [(i, n, total, total / n) for i, (_, n, total) in enumerate(_rounds(cliques, vertices, k, eps))]
    return cliques.sparkSession.createDataFrame(rows, "round int, n long, cliques long, density double")


def peel_batch_members(cliques: DataFrame, vertices: DataFrame, k: int, eps: float = 0.1) -> DataFrame:
    """(v, density): the vertices of the densest round; all vertices, with density 0, where there is no clique."""
    best = (0.0, vertices.select("v"))
    for vs, n, total in _rounds(cliques, vertices, k, eps):
        best = max(best, (total / n, vs), key=lambda x: x[0])
    return best[1].withColumn("density", F.lit(best[0]))


def greedy(rows: np.ndarray, n: int) -> tuple[list[int], list[int], float, int]:
    """(removal order, clique core numbers, best density, size of the set that has it): least loaded vertex first, lowest id on ties."""
    at = [[] for _ in range(n)]
    for c, m in enumerate(rows.tolist()):
        for v in m:
            at[v].append(c)
    deg, alive = [len(x) for x in at], [True] * len(rows)
    heap, gone, order, core, top = [(d, v) for v, d in enumerate(deg)], [False] * n, [], [0] * n, 0
    heapq.heapify(heap)
    total, best = len(rows), (len(rows) / n, n)
    while heap:
        d, v = heapq.heappop(heap)
        if gone[v] or d != deg[v]:
            continue
        gone[v] = True
        order.append(v)
        top = max(top, d)
        core[v] = top
        for c in at[v]:
            if alive[c]:
                alive[c] = False
                total -= 1
                for u in rows[c].tolist():
                    if not gone[u]:
                        deg[u] -= 1
                        heapq.heappush(heap, (deg[u], u))
        if (m := n - len(order)) and (total / m, m) > best:
            best = (total / m, m)
    return order, core, *best


def peel_greedy(cliques: DataFrame, budget: int = 5_000_000) -> DataFrame:
    """(v, removed_at, clique_core, member, best_density) of greedy peeling; member: is v in the densest set seen. Inherently sequential, in one task."""
    if (size := cliques.count()) > budget:
        raise MemoryError(f"{size} cliques exceed the budget of {budget} for one task; use peel_batch")

    def run(f: pd.DataFrame) -> pd.DataFrame:
        ids, at = np.unique(np.stack(f["members"].to_numpy()), return_inverse=True)
        order, core, best, size = greedy(at.reshape(len(f), -1), len(ids))
        step = np.empty(len(ids), np.int64)
        step[order] = np.arange(len(ids))
        return pd.DataFrame({"v": ids, "removed_at": step, "clique_core": core, "member": step >= len(ids) - size, "best_density": best})

    return cliques.select("members", F.lit(0).alias("g")).groupBy("g").applyInPandas(run, "v long, removed_at long, clique_core long, member boolean, best_density double")
