"""Roots for cliques of one size, made block by block: lists of neighbours travel once to each block of roots, not with each arc.

Vertices are ordered by id, those of high degree after all others by degree. A root keeps of its later neighbours, and of the arcs among
them, what can be in a clique of k members; so such roots list all cliques of k members, and no smaller ones.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.shared import keep
from . import cliques as cl
from . import graph, lister

SCHEMA = "u long, outs array<long>, heads array<int>, tails array<int>"


def degrees(edges: DataFrame) -> DataFrame:
    """(v, deg) of stored edges, counted in few tasks, so that few rows of a vertex travel."""
    return keep(graph.degrees(edges.coalesce(edges.sparkSession.sparkContext.defaultParallelism)), tidy=True)


def roots(edges: DataFrame, k: int, counted: DataFrame | None = None, room: int = 4_000_000, hubs: int = 100_000) -> DataFrame:
    """(u, outs, heads, tails) of each root of a k-clique: later neighbours, and the arcs among them by their positions in outs.

    Edges are stored. A task holds the arcs of one block of roots, about `room`, and takes the neighbours' lists in turn; at most `hubs`
    vertices, of more than four times the mean degree, come last. counted: degrees(edges).
    """
    if k < 2:
        raise ValueError("k must be at least 2")
    spark = edges.sparkSession
    deg = degrees(edges) if counted is None else counted
    n, low, top, ends = deg.agg(F.count(F.lit(1)), F.min("v"), F.max("v"), F.sum("deg")).first()
    if not n:
        return spark.createDataFrame([], SCHEMA)
    late = [r["v"] for r in deg.where(F.col("deg") > 4 * ends / n).orderBy(F.desc("deg"), F.desc("v")).limit(hubs).select("v").collect()][::-1]
    a, b = F.col("src"), F.col("dst")
    if late:
        names = spark.createDataFrame([(v, top + 1 + i) for i, v in enumerate(late)], "v long, w long")
        for c in ("src", "dst"):
            edges = edges.join(F.broadcast(names.select(F.col("v").alias(c), F.col("w").alias(f"{c}_late"))), c, "left")
        a, b = F.coalesce("src_late", "src"), F.coalesce("dst_late", "dst")
    arcs = edges.select(F.least(a, b).alias("a"), F.greatest(a, b).alias("b"))
    m, spread = ends // 2, spark.sparkContext.defaultParallelism
    pieces = int(max(-(-m // room), min(spread, -(-m // 200_000))))
    cuts = sorted(set(arcs.agg(F.percentile_approx("a", [i / pieces for i in range(1, pieces)], 10_000)).first()[0])) if pieces > 1 else []
    offset = "int" if top + len(late) - low < 1 << 31 else "long"
    adj = keep(arcs.repartition("a").groupBy("a").agg(F.sort_array(F.collect_list((F.col("b") - F.col("a")).cast(offset))).alias("near")), tidy=True)
    block = F.size(F.filter(F.array(*[F.lit(c).cast("long") for c in cuts]), lambda c: c < F.col("a"))) if cuts else F.lit(0)
    adj = adj.withColumn("block", block)
    # the last neighbour of a block's roots: no later list is of use there
    far = dict(adj.groupBy("block").agg(F.max(F.col("a") + F.element_at("near", -1))).collect())
    ends_at = F.array(*[F.lit(far.get(r, low - 1)).cast("long") for r in range(len(cuts) + 1)])
    to = F.filter(F.sequence(F.lit(0), F.col("block")), lambda r: F.get(ends_at, r) >= F.col("a"))
    sent = adj.select(F.explode(to).alias("r"), "a", "near", "block").select("r", "a", "near", (F.col("r") == F.col("block")).alias("own"))
    names = np.array(late, np.int64)

    def run(batches):
        cell = at = None
        for f in batches:
            r = f.column(0).to_numpy()
            for lo, hi in _runs(r):
                if r[lo] != at:
                    if cell:
                        yield from cell.finish()
                    cell, at = _Cell(k, top, names), r[lo]
                own = f.column(3).to_numpy(zero_copy_only=False)[lo:hi]
                mid = lo + int(own.sum())  # own lists come first
                for x, y, mine in ((lo, mid, True), (mid, hi, False)):
                    if y > x:
                        part = f.slice(x, y - x)
                        v, near = part.column(1).to_numpy(), part.column(2)
                        size = np.diff(near.offsets.to_numpy()).astype(np.int64)
                        cell.take(v, size, near.flatten().to_numpy() + np.repeat(v, size), mine)
        if cell:
            yield from cell.finish()

    return sent.repartitionById(len(cuts) + 1, F.col("r").cast("int")).sortWithinPartitions("r", "a").mapInArrow(run, SCHEMA)


def _runs(r: np.ndarray) -> list[tuple[int, int]]:
    """Bounds of the runs of equal values."""
    if not len(r):
        return []
    cut = [0, *(np.flatnonzero(np.diff(r)) + 1).tolist(), len(r)]
    return list(zip(cut, cut[1:]))


def _spans(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The numbers start[i] .. start[i] + size[i] - 1 for each i in turn."""
    return np.repeat(start - np.cumsum(size) + size, size) + np.arange(size.sum())


class _Cell:
    """A block of roots: its arcs, and the arcs found among the later neighbours of one root."""

    def __init__(self, k: int, top: int, late: np.ndarray, step: int = 1_000_000):
        self.k, self.top, self.late, self.step = k, top, late, step
        self.own, self.found, self.ready = [], [], False

    def take(self, v, size, outs, mine: bool) -> None:
        if mine:
            self.own.append((v, size, outs))
            return
        self._index()
        self._meet(v, size, outs)

    def _index(self) -> None:
        if self.ready:
            return
        self.ready = True
        self.u, size, outs = (np.concatenate(x) for x in zip(*self.own))
        self.owner = np.repeat(np.arange(len(size), dtype=np.int32), size)
        self.names, at = np.unique(outs, return_inverse=True)
        self.at = at.astype(np.int32)
        self.of = np.argsort(self.at, kind="stable").astype(np.int32)  # arcs by the neighbour they lead to
        self.first = np.concatenate([[0], np.cumsum(np.bincount(self.at, minlength=len(self.names)))])
        self.keys = self.owner.astype(np.int64) * len(self.names) + self.at
        self.bits = max(16, int(4 * len(self.keys)).bit_length())
        self.maybe = np.zeros(1 << self.bits, bool)
        self.maybe[self._hash(self.keys)] = True
        own, self.own = self.own, []
        for x in own:
            self._meet(*x)

    def _hash(self, keys):
        return (keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)

    def _place(self, v):
        i = np.minimum(np.searchsorted(self.names, v), len(self.names) - 1)
        return i, self.names[i] == v

    def _meet(self, v, size, outs) -> None:
        """Roots that have v as a later neighbour learn which of v's later neighbours are theirs."""
        i, known = self._place(v)
        w, seen = self._place(outs)
        seen &= np.repeat(known, size)
        left = np.bincount(np.repeat(np.arange(len(v)), size)[seen], minlength=len(v))
        start, w = np.cumsum(left) - left, w[seen]
        times = np.where(known & (left > 0), self.first[i + 1] - self.first[i], 0)
        arc, row = self.of[_spans(self.first[i], times)], np.repeat(np.arange(len(v)), times)
        done = np.cumsum(left[row])
        lo = 0
        while lo < len(arc):
            hi = max(lo + 1, int(np.searchsorted(done, (done[lo - 1] if lo else 0) + self.step, "right")))
            a, r = arc[lo:hi], row[lo:hi]
            head = np.repeat(a, left[r])
            key = self.owner[head].astype(np.int64) * len(self.names) + w[_spans(start[r], left[r])]
            some = np.flatnonzero(self.maybe[self._hash(key)])
            key = key[some]
            tail = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
            right = self.keys[tail] == key
            self.found.append((head[some][right], tail[right].astype(np.int32)))
            lo = hi

    def finish(self):
        self._index()
        head, tail = (np.concatenate([*x, np.zeros(0, np.int32)]) for x in (zip(*self.found) if self.found else ((), ())))
        self.found = []
        while True:  # a member of a k-clique with the root has k - 2 neighbours among the root's
            n = np.bincount(head, minlength=len(self.at)) + np.bincount(tail, minlength=len(self.at))
            alive = n >= self.k - 2
            stays = alive[head] & alive[tail]
            if stays.all():
                break
            head, tail = head[stays], tail[stays]
        order = np.lexsort((tail, head))
        head, tail, arcs = head[order], tail[order], np.flatnonzero(alive)
        per_root = np.bincount(self.owner[arcs], minlength=len(self.u))
        base = np.cumsum(per_root) - per_root
        new = np.cumsum(alive) - 1
        local = lambda x: (new[x] - base[self.owner[x]]).astype(np.int32)
        inner = np.bincount(self.owner[head], minlength=len(self.u))
        kept = np.flatnonzero(per_root)
        u, outs, per_root, inner, head, tail = self._named(self.u[kept]), self._named(self.names[self.at[arcs]]), per_root[kept], inner[kept], local(head), local(tail)
        o, p = (np.concatenate([[0], np.cumsum(x)]) for x in (per_root, inner))
        for i in range(0, len(u), 2000):
            j = min(i + 2000, len(u))
            lists = [pa.ListArray.from_arrays(pa.array((at[i : j + 1] - at[i]).astype(np.int32)), pa.array(x[at[i] : at[j]])) for at, x in ((o, outs), (p, head), (p, tail))]
            yield pa.RecordBatch.from_arrays([pa.array(u[i:j]), *lists], ["u", "outs", "heads", "tails"])

    def _named(self, v):
        out, late = v.astype(np.int64), v > self.top
        out[late] = self.late[out[late] - self.top - 1]
        return out


def _masks(n: int, heads, tails) -> list[int]:
    out = [0] * n
    for h, t in zip(heads.tolist(), tails.tolist()):
        out[h] |= 1 << t
    return out


def count(found: DataFrame, k: int, members: DataFrame | None = None) -> DataFrame:
    """One row: the k-cliques of roots(edges, k); members: those among these vertices (column v), which all tasks hold."""
    import pandas as pd

    among = None
    if members is not None:
        ids = np.sort(np.array([r["v"] for r in members.select("v").collect()], np.int64))
        among = found.sparkSession.sparkContext.broadcast(ids)

    def inside(v):
        ids = among.value
        return ids[np.minimum(np.searchsorted(ids, v), len(ids) - 1)] == v if len(ids) else np.zeros(len(v), bool)

    def run(frames):
        for f in frames:
            total = 0
            for chosen, outs, heads, tails in zip([True] * len(f) if among is None else inside(f["u"].to_numpy()), f["outs"], f["heads"], f["tails"]):
                if chosen:
                    cand = None if among is None else sum(1 << j for j in np.flatnonzero(inside(outs)).tolist())
                    if cand is None or cand.bit_count() >= k - 1:
                        total += lister.count(_masks(len(outs), heads, tails), k - 1, cand)
            yield pd.DataFrame({"c": [total]})

    return found.mapInPandas(run, "c long").agg(F.coalesce(F.sum("c"), F.lit(0)).cast("long").alias("cliques"))


def stream(found: DataFrame, k: int) -> DataFrame:
    """Each k-clique of roots(edges, k) once, as cliques.stream."""

    def run(batches):
        for f in batches:
            u, outs, heads, tails = (f.column(c) for c in ("u", "outs", "heads", "tails"))
            at, ids, hp = outs.offsets.to_numpy(), outs.values.to_numpy(), heads.offsets.to_numpy()
            h, t = heads.values.to_numpy(), tails.values.to_numpy()
            tp, u = tails.offsets.to_numpy(), u.to_numpy()
            for i in range(len(u)):
                masks = _masks(int(at[i + 1] - at[i]), h[hp[i] : hp[i + 1]], t[tp[i] : tp[i + 1]])
                flat = []
                for path in lister.each(masks, k - 1, lister.picks("forward")):
                    flat += path
                    if len(flat) >= 200_000:
                        yield _batch(u[i], ids[at[i] : at[i + 1]], flat, k)
                        flat = []
                if flat:
                    yield _batch(u[i], ids[at[i] : at[i + 1]], flat, k)

    def _batch(root, outs, flat, k):
        rest = outs[np.array(flat)].reshape(-1, k - 1)
        rows = np.concatenate([np.full((len(rest), 1), root), rest], axis=1)
        lists = pa.ListArray.from_arrays(pa.array(np.arange(0, rows.size + 1, k, dtype=np.int32)), pa.array(rows.ravel()))
        return pa.RecordBatch.from_arrays([lists], ["members"])

    return found.mapInArrow(run, "members array<long>")


def sample(found: DataFrame, k: int, rate: float, seed: int = 1) -> DataFrame:
    """cliques.sample of the k-cliques of roots(edges, k), which are listed and not stored."""
    return cl.sample(stream(found, k), rate, seed)
