"""Weighted hyperedges (members, w): quotients, densities, the chain of ever less dense blocks."""

from __future__ import annotations

from fractions import Fraction

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .exact import max_flow


def weighted(cliques: DataFrame) -> DataFrame:
    return cliques.select("members", F.lit(1).cast("long").alias("w"))


def quotient(hyperedges: DataFrame, gone: DataFrame) -> DataFrame:
    """Hyperedges without the vertices of gone (column v); equal rests merge and empty ones go."""
    h = hyperedges.groupBy(F.array_sort("members").alias("key")).agg(F.sum("w").alias("w"))
    left = h.select("key", "w", F.explode("key").alias("v")).join(gone.select("v").distinct(), "v", "left_anti")
    rest = left.groupBy("key", "w").agg(F.sort_array(F.collect_list("v")).alias("members"))
    return rest.groupBy("members").agg(F.sum("w").alias("w"))


def density(hyperedges: DataFrame, members: DataFrame) -> DataFrame:
    """One row (s, weight, density) of the hyperedges that lie inside members (column v)."""
    s = members.select("v").distinct()
    h = hyperedges.select(F.array_sort("members").alias("key"), "w")
    full = h.groupBy("key").agg(F.sum("w").alias("w")).select("key", "w", F.explode("key").alias("v")).join(s, "v").groupBy("key", "w").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == F.size("key"))
    return full.agg(F.coalesce(F.sum("w"), F.lit(0)).alias("weight")).join(s.agg(F.count(F.lit(1)).alias("s"))).select("s", "weight", (F.col("weight") / F.nullif("s", F.lit(0))).alias("density"))


def densest_rows(rows: list[tuple[int, ...]], n: int) -> tuple[set[int], Fraction]:
    """The largest densest set of n vertices; a hyperedge of weight w stands w times in rows."""
    best = set(range(n))
    while True:
        inside = sum(best.issuperset(c) for c in rows)
        if not inside:
            return set(range(n)), Fraction(0)
        flow, tight = max_flow(rows, n, len(best), inside)
        if flow == len(best) * len(rows):
            return tight, Fraction(inside, len(best))
        best = tight  # a denser set


def chain_rows(rows: list[tuple[int, ...]], n: int) -> list[tuple[list[int], Fraction]]:
    """Blocks of strictly falling density: the largest densest set, then that of the quotient, and so on."""
    left, out = list(range(n)), []
    while left:
        at = {v: i for i, v in enumerate(left)}
        got, dense = densest_rows([tuple(at[v] for v in c) for c in rows], len(left))
        block = {left[i] for i in got}
        out.append((sorted(block), dense))
        rows = [r for c in rows if (r := tuple(v for v in c if v not in block))]
        left = [v for v in left if v not in block]
    return out


def _in_one_task(hyperedges: DataFrame, budget: int, solve, schema: str) -> DataFrame:
    size = hyperedges.agg(F.coalesce(F.sum("w"), F.lit(0))).first()[0]
    if size > budget:
        raise MemoryError(f"total weight {size} exceeds the budget of {budget} for one task; use split_by_load")

    def run(f: pd.DataFrame) -> pd.DataFrame:
        ids = np.unique(np.concatenate(f["members"].to_list()))
        rows = [tuple(np.searchsorted(ids, m).tolist()) for m, w in zip(f["members"], f["w"]) for _ in range(int(w))]
        return solve(rows, ids)

    return hyperedges.select("members", "w", F.lit(0).alias("g")).groupBy("g").applyInPandas(run, schema)


def densest(hyperedges: DataFrame, budget: int = 1_000_000) -> DataFrame:
    """(v, density) of the largest densest set; exact, in one task within the budget."""

    def solve(rows, ids):
        members, dense = densest_rows(rows, len(ids))
        return pd.DataFrame({"v": ids[sorted(members)], "density": float(dense)})

    return _in_one_task(hyperedges, budget, solve, "v long, density double")


def decomposition(hyperedges: DataFrame, budget: int = 1_000_000) -> DataFrame:
    """(v, block, density): the exact chain, block 1 the densest; in one task within the budget."""

    def solve(rows, ids):
        return pd.DataFrame([(int(ids[v]), b, float(d)) for b, (block, d) in enumerate(chain_rows(rows, len(ids)), 1) for v in block], columns=["v", "block", "density"])

    return _in_one_task(hyperedges, budget, solve, "v long, block int, density double")
