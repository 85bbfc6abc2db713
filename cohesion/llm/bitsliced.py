"""Exact top-k inner product over a bit-sliced index.

A block of rows is stored as bitmaps: one per attribute and bit of its quantised value (shifted to be
non-negative). A query adds the slices of all attributes, weighted by the bits of its own components, with
carry-save bitmap adders. The top rows are picked from the most significant sum slice downward; rows that tie
at the boundary are resolved by smaller vec_id.

Null vectors, and those holding null or non-finite components, take no part. Only vectors of the same length
are compared. Components beyond 2^31 after scaling raise an error. Repeated ids count as separate rows, and a
query skips all rows of its own id. Empty tables give no rows. Only the two named columns are read, so other columns cannot clash.

Blocks of the index rest where they are; batches of queries are sent to each, and a task reads its block, then the batches one by one.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import apply_frames, map_frames, settle

HITS = "query_id long, vec_id long, score long"


def build(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """values (rows, dims) ints -> slices (dims, bits, words) of value - low, and low per attribute."""
    low = values.min(axis=0)
    shifted = (values - low).astype(np.uint64)
    bits = max(1, int(shifted.max()).bit_length())
    pad = -len(shifted) % 64
    shifted = np.pad(shifted, ((0, pad), (0, 0)))
    out = np.empty((values.shape[1], bits, len(shifted) // 64), dtype=np.uint64)
    for b in range(bits):
        on = ((shifted >> np.uint64(b)) & np.uint64(1)).astype(np.uint8)
        out[:, b] = np.packbits(on.T.copy(), axis=1, bitorder="little").view("<u8")
    return out, low


def add_slices(slices: np.ndarray, query: np.ndarray, mask: np.ndarray) -> tuple[list[np.ndarray], int]:
    """Sum slices (least first) of the inner product, and what must be added to each sum.

    A negative weight -w uses the complement of the attribute: -w*u = w*(full - u) - w*full.
    """
    dims, bits, _ = slices.shape
    full, columns, shift = (1 << bits) - 1, {}, 0
    for d in range(dims):
        w = int(query[d])
        if not w:
            continue
        rows = slices[d] if w > 0 else (~slices[d]) & mask
        shift -= 0 if w > 0 else -w * full
        for c in range(abs(w).bit_length()):
            if abs(w) >> c & 1:
                for b in range(bits):
                    columns.setdefault(b + c, []).append(rows[b])
    sums, at = [], 0
    columns = {k: np.stack(v) for k, v in columns.items()}
    while columns and at <= max(columns):
        m = columns.pop(at, None)
        carries = []
        while m is not None and len(m) > 2:
            n = len(m) // 3
            a, b, c = m[:n], m[n : 2 * n], m[2 * n : 3 * n]
            half = a ^ b
            carries.append((a & b) | (half & c))
            m = np.concatenate([half ^ c, m[3 * n :]])
        if m is not None and len(m) == 2:
            carries.append((m[:1] & m[1:]))
            m = m[:1] ^ m[1:]
        sums.append(m[0] if m is not None else np.zeros_like(mask))
        if carries:
            columns[at + 1] = np.concatenate([*([columns[at + 1]] if at + 1 in columns else []), *carries])
        at += 1
    return sums, shift


def top_rows(sums: list[np.ndarray], among: np.ndarray, k: int) -> np.ndarray:
    """Positions of the k largest sums among a bitmap, ties to the first positions."""
    sure, tied, need = np.zeros_like(among), among.copy(), k
    for s in reversed(sums):
        hit = tied & s
        n = int(np.bitwise_count(hit).sum())
        if n >= need:
            tied = hit
        else:
            sure |= hit
            tied &= ~s
            need -= n
    positions = lambda x: np.flatnonzero(np.unpackbits(x.view(np.uint8), bitorder="little"))
    return np.concatenate([positions(sure), positions(tied)[:need]])


def search(vectors: DataFrame, is_query=None, k: int = 5, scale: int = 256, block_rows: int = 16384, block_queries: int = 64, lanes: int = 64, vec: str = "embedding", key: str = "vec_id") -> DataFrame:
    """query_id, rank, vec_id, score of the k best other rows of each query row."""
    is_query = (lambda c: c % 50 == 0) if is_query is None else is_query
    x = vectors.select(F.col(key).cast("long").alias("vec_id"), F.transform(vec, lambda e: F.floor(e.cast("double") * scale)).cast("array<long>").alias("q"), F.col(vec).alias("e"))
    bad = F.exists("e", lambda e: F.coalesce(F.isnan(e) | (F.abs(e.cast("double")) == float("inf")), F.lit(True)))
    x = x.where(F.col("vec_id").isNotNull() & F.col("e").isNotNull() & ~bad & (F.size("e") > 0)).select("vec_id", "q", F.size("q").alias("dim"), F.exists("q", lambda v: F.abs(v) > 2**31).alias("huge"))
    x = settle(x, "quantised")
    n = x.agg(F.count(F.lit(1)).alias("n"), F.count_if(is_query(F.col("vec_id"))).alias("q"), F.coalesce(F.bool_or("huge"), F.lit(False)).alias("huge")).first()
    if n["huge"]:
        raise ValueError("components beyond 2^31 after scaling")
    nb, nq = max(1, -(-n["n"] // block_rows)), max(1, -(-n["q"] // block_queries))
    # few blocks are copied so that all tasks have work: the copies are bounded by the number of lanes
    lanes = max(1, min(nq, lanes // nb))

    def pack(key, f: pd.DataFrame) -> pd.DataFrame:
        f = f.sort_values("vec_id", kind="stable")
        slices, low = build(np.stack(f["q"].to_numpy()).astype(np.int64))
        return pd.DataFrame({"dim": [int(f["dim"].iloc[0])], "b": [int(key[1])], "ids": [f["vec_id"].to_numpy(dtype="<i8").tobytes()], "bits": [slices.shape[1]], "low": [low.astype("<i8").tobytes()], "slices": [slices.tobytes()]})

    own = x.withColumn("b", F.pmod(F.xxhash64("vec_id"), F.lit(nb)).cast("int"))
    index = settle(apply_frames(own.groupBy("dim", "b"), pack, "dim int, b int, ids binary, bits int, low binary, slices binary"), "slices")
    batch = F.pmod(F.xxhash64("vec_id", F.lit(1)), F.lit(nq)).cast("int")
    asked = x.where(is_query(F.col("vec_id"))).withColumn("qb", batch).groupBy("dim", "qb").agg(F.collect_list(F.struct("vec_id", "q")).alias("a"))
    blocks = index.withColumn("lane", F.explode(F.sequence(F.lit(0), F.lit(lanes - 1)))).select("dim", "b", "lane", F.lit(-1).alias("qb"), "ids", "bits", "low", "slices", F.lit(None).cast("array<long>").alias("qid"), F.lit(None).cast("array<long>").alias("qv"))
    sent = asked.withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(nb - 1)))).select("dim", "b", (F.col("qb") % lanes).alias("lane"), "qb", *[F.lit(None).cast(t).alias(c) for c, t in (("ids", "binary"), ("bits", "int"), ("low", "binary"), ("slices", "binary"))], F.col("a.vec_id").alias("qid"), F.flatten("a.q").alias("qv"))
    work = blocks.unionByName(sent).repartition("dim", "b", "lane").sortWithinPartitions("dim", "b", "lane", "qb")

    def run(frames):
        held = None
        for f in frames:
            for r in f.itertuples():
                if r.qb < 0:
                    ids, low = np.frombuffer(r.ids, "<i8"), np.frombuffer(r.low, "<i8")
                    slices = np.frombuffer(r.slices, np.uint64).reshape(int(r.dim), int(r.bits), -1)
                    mask = np.packbits(np.arange(slices.shape[2] * 64) < len(ids), bitorder="little").view(np.uint64)
                    held = (r.dim, r.b, r.lane)
                    continue
                if held != (r.dim, r.b, r.lane):  # no rows of this length in the block
                    continue
                out = []
                for qid, q in zip(r.qid, np.asarray(r.qv, dtype=np.int64).reshape(-1, int(r.dim))):
                    sums, shift = add_slices(slices, q, mask)
                    own, among = np.flatnonzero(ids == qid), mask.copy()
                    for p in own:
                        among[p >> 6] &= ~(np.uint64(1) << np.uint64(p & 63))
                    base = shift + int(q @ low)
                    for p in top_rows(sums, among, k):
                        score = sum(int(s[p >> 6] >> np.uint64(p & 63) & np.uint64(1)) << i for i, s in enumerate(sums))
                        out.append((int(qid), int(ids[p]), score + base))
                yield pd.DataFrame(out, columns=["query_id", "vec_id", "score"])

    hits = map_frames(work, run, HITS)
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return hits.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
