"""Sainte-Lague apportionment of equal-token blocks to sources and shards, then seeded block selection.

Sources share a budget by weight; a target stops at `most` times its source's size and the excess is dealt
again. Blocks go to the highest quotients size / (2 * seats + 1). A block is at most a `fine`-th of the smallest positive
target, so small sources keep their share however large the corpus is. Each source is split in hash shards of at most
about `blocks` blocks, its seats are apportioned to them the same way, and a seeded choice of blocks fills each shard's quota.

Null text has size 0; null source is a source of its own, ordered last; null ids and repeated rows are
ordinary rows; empty tables give no rows. One row per source reaches the driver; more than `max_sources`
raises an error.
"""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import apply_frames, settle

RESULT = "doc_id long, source string, size long, taken long"
WORDS = r"[^\x20\x09-\x0D]+"


def targets(sizes: list[int], weights: list[float], share: float = 1.5, most: float = 2.0) -> list[float]:
    """Shares of share * sum(sizes) by weight, none above most * size."""
    left, goal, free = share * sum(sizes), [0.0] * len(sizes), set(range(len(sizes)))
    while free:
        unit = left / sum(weights[i] for i in free)
        full = {i for i in free if unit * weights[i] > most * sizes[i]}
        for i in full or free:
            goal[i] = float(most * sizes[i]) if full else unit * weights[i]
        left -= sum(goal[i] for i in full)
        if not full:
            break
        free -= full
    return goal


def sainte_lague(wants: np.ndarray, seats: int, limits: np.ndarray | None = None) -> np.ndarray:
    """Integer seats by highest quotients want / (2s + 1), ties to the first, never above limits."""
    wants = np.asarray(wants, dtype=float)
    limits = np.full(len(wants), np.iinfo(np.int64).max) if limits is None else np.asarray(limits)
    if seats <= 0 or wants.sum() <= 0:
        return np.zeros(len(wants), dtype=np.int64)
    # all seats above some quotient first (the smallest that does not overfill), then single seats by quotient
    fill = lambda d: np.minimum(np.floor(wants / d + 0.5), limits).astype(np.int64)
    low, high = 0.0, 2.0 * float(wants.sum()) + 1.0
    for _ in range(100):
        mid = (low + high) / 2
        low, high = (low, mid) if mid > 0 and wants.max() / mid < 2**62 and fill(mid).sum() <= seats else (mid, high)
    got = fill(high * (1 + 1e-9))
    left = int(seats - got.sum())
    heap = [(-wants[i] / (2 * got[i] + 1), i) for i in np.flatnonzero((got < limits) & (wants > 0)).tolist()]
    heapq.heapify(heap)
    while left > 0 and heap:
        _, i = heapq.heappop(heap)
        got[i] += 1
        left -= 1
        if got[i] < limits[i]:
            heapq.heappush(heap, (-wants[i] / (2 * got[i] + 1), i))
    return got


def block_words(goal: list[float], blocks: int, fine: int) -> int:
    """Words of a block: a share of all targets, and a small share of the smallest positive one."""
    return max(1, int(min([sum(goal) / blocks, *(g / fine for g in goal if g > 0)])))


def whole_times(sizes: np.ndarray, words: int) -> np.ndarray:
    """How often each document, in the given order, is taken whole so that about `words` words are taken.

    All documents come equally often; one copy more goes to the first ones, up to one that would not fit, and to the later one, of
    those that fit in what is then left, that fills it best.
    """
    total = int(sizes.sum())
    if total == 0:
        return np.zeros(len(sizes), dtype=np.int64)
    times = np.full(len(sizes), words // total, dtype=np.int64)
    ends, left = sizes.cumsum(), words % total
    n = int(np.searchsorted(ends, left, side="right"))
    times[:n] += 1
    left -= int(ends[n - 1]) if n else 0
    rest = sizes[n:]
    if left and len(rest):
        off = np.where(rest > 0, np.abs(rest - left), left)
        best = int(np.argmin(off))
        times[n + best] += off[best] < left
    return times


def plan(docs: DataFrame, weights, share: float, most: int, seed: int, blocks: int, shard_words: int, shard_rows: int, max_sources: int, fine: int, few: bool = True):
    """(rows with source, shard and the shard's seats, facts of the sources, words of a block); few: at most `blocks` blocks in a shard."""
    sized = settle(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), F.coalesce(F.regexp_count("text", F.lit(WORDS)), F.lit(0)).cast("long").alias("size")), "sizes")
    spark = docs.sparkSession
    rows = sized.groupBy("source").agg(F.sum("size").alias("size"), F.count(F.lit(1)).alias("rows")).limit(max_sources + 1).collect()
    if len(rows) > max_sources:
        raise ValueError(f"more than {max_sources} sources")
    rows.sort(key=lambda r: (r["source"] is None, r["source"] or ""))
    sizes = [r["size"] for r in rows]
    goal = targets(sizes, [float(weights[i % len(weights)]) for i in range(len(rows))], share, most)
    block = block_words(goal, blocks, fine)
    parts = [max(1, -(-r["size"] // (min(shard_words, blocks * block) if few else shard_words)), -(-r["rows"] // shard_rows)) for r in rows]
    quota = sainte_lague(np.array(goal), int(round(sum(goal) / block)), np.array([most * -(-s // block) for s in sizes])) if rows else []
    facts = spark.createDataFrame([(r["source"], s, g, p, int(q)) for r, s, g, p, q in zip(rows, sizes, goal, parts, quota)], "source string, source_size long, target double, shards long, quota long")
    x = sized.join(F.broadcast(facts), sized["source"].eqNullSafe(facts["source"]), "left")
    keyed = x.select("doc_id", sized["source"], "size", "source_size", "target", "quota", shard_of(F.col("doc_id"), F.col("shards"), seed).alias("shard"))
    per_shard = keyed.groupBy("source", "shard", "quota").agg(F.sum("size").alias("words"))

    def deal(key, f: pd.DataFrame) -> pd.DataFrame:
        f = f.sort_values("shard", kind="stable")
        words = f["words"].to_numpy(dtype=np.int64)
        return f.assign(seats=sainte_lague(words, int(f["quota"].iloc[0]), most * -(-words // block)))[["source", "shard", "seats"]]

    # one row per shard meets in the task of its source
    seats = apply_frames(per_shard.groupBy("source"), deal, "source string, shard long, seats long").withColumnRenamed("source", "s").withColumnRenamed("shard", "h")
    full = keyed.join(seats, keyed["source"].eqNullSafe(seats["s"]) & (keyed["shard"] == seats["h"]), "left").drop("s", "h")
    return full, facts, block


def shard_of(doc_id, shards, seed: int):
    return F.pmod(F.xxhash64(doc_id, F.lit(seed)), shards)


def order_of(doc_id, seed: int):
    """The seeded order of documents; ties, which are rows of one id or chance, go by id."""
    return F.xxhash64(doc_id, F.lit(seed + 1))


def block_taken(sizes: np.ndarray, seats: int, block: int, seed: list[int]) -> np.ndarray:
    """Words that each document, in the given order, gives when `seats` blocks of the shard are chosen by seed, repeats as even as can be."""
    ends = sizes.cumsum()
    total = int(ends[-1])
    n = -(-total // block)
    if not n:
        return np.zeros(len(sizes), dtype=np.int64)
    times = np.full(n, seats // n, dtype=np.int64)
    times[np.random.default_rng(seed).permutation(n)[: seats % n]] += 1
    edges = np.minimum(np.arange(n + 1, dtype=np.int64) * block, total)
    below = np.concatenate([[0], (times * np.diff(edges)).cumsum()])

    def upto(p):
        b = np.minimum(p // block, n - 1)
        return below[b] + times[b] * (p - edges[b])

    return upto(ends) - upto(ends - sizes)


def mix(docs: DataFrame, weights=(3, 1, 2), share: float = 1.5, most: int = 2, seed: int = 7, blocks: int = 200_000, shard_words: int = 8_000_000, shard_rows: int = 8_000, max_sources: int = 100_000, fine: int = 500) -> DataFrame:
    """Per document: size, source_size, target of its source, taken words (repeats counted)."""
    full, _, block = plan(docs, weights, share, most, seed, blocks, shard_words, shard_rows, max_sources, fine)

    def choose(key, f: pd.DataFrame) -> pd.DataFrame:
        f = f.sort_values(["o", "doc_id", "size"], kind="stable", na_position="first")
        seats = f["seats"].iloc[0]
        f["taken"] = block_taken(f["size"].to_numpy(dtype=np.int64), 0 if pd.isna(seats) else int(seats), block, [seed, int(key[1])])
        return f

    keyed = full.withColumn("o", order_of(F.col("doc_id"), seed))
    return apply_frames(keyed.groupBy("source", "shard"), choose, "doc_id long, source string, size long, source_size long, target double, taken long")


def take_whole(docs: DataFrame, weights=(3, 1, 2), share: float = 1.5, most: int = 2, seed: int = 7, blocks: int = 200_000, shard_words: int = 8_000_000, shard_rows: int = 8_000, max_sources: int = 100_000, fine: int = 500, max_shards: int = 50_000) -> DataFrame:
    """docs with each row as often as the mixture takes it, whole documents only, so that each shard's words are met.

    A shard's choice is said by one row (copies for all, where the extra copies end in the seeded order, and one document more), so the
    texts are read once more and never shuffled. Documents without a word are left out. Shards grow beyond `shard_rows` rows where there
    would be more than `max_shards`, so what is broadcast stays below some megabytes.
    """
    n = docs.count()
    rows = max(shard_rows, -(-2 * n // max_shards))
    full, facts, block = plan(docs, weights, share, most, seed, blocks, max(shard_words, rows * 1000), rows, max_sources, fine, False)

    def choose(key, f: pd.DataFrame) -> pd.DataFrame:
        # rows of one id are one document
        f = f.groupby(["o", "doc_id"], dropna=False, sort=True).agg(size=("size", "sum"), seats=("seats", "first")).reset_index()
        sizes = f["size"].to_numpy(dtype=np.int64)
        seats = 0 if pd.isna(f["seats"].iloc[0]) else int(f["seats"].iloc[0])
        times = whole_times(sizes, min(seats * block, most * int(sizes.sum())))
        low = int(times.min())
        more = np.flatnonzero(times > low)
        n = int(np.argmin(times > low)) if len(more) else 0
        cut = f.iloc[n - 1] if n else None
        late = [int(i) for i in more if i >= n]
        one = f.iloc[late[0]] if late else None
        cell = lambda r, c: None if r is None or r[c] is pd.NA else int(r[c])
        out = {"source": key[0], "shard": int(key[1]), "times": low, "cut": cell(cut, "o"), "cut_id": cell(cut, "doc_id"), "more": cell(one, "o"), "more_id": cell(one, "doc_id")}
        return pd.DataFrame({k: pd.array([v], "string" if k == "source" else "Int64") for k, v in out.items()})

    keyed = full.withColumn("o", order_of(F.col("doc_id"), seed)).select("source", "shard", "o", "doc_id", "size", "seats")
    cuts = settle(apply_frames(keyed.groupBy("source", "shard"), choose, "source string, shard long, times long, cut long, cut_id long, more long, more_id long"), "cuts")
    cuts = cuts.select(F.col("source").alias("_of_cut"), *[F.col(c).alias(f"_{c}") for c in cuts.columns[1:]])
    # the row travels as one column, so no name can clash
    x = docs.select(F.struct([docs[c] for c in docs.columns]).alias("_row"), docs["doc_id"].cast("long").alias("_id"), docs["source"].cast("string").alias("_source"), docs["text"].alias("_text"))
    x = x.where(F.regexp_count("_text", F.lit(WORDS)) > 0).drop("_text")
    shards = F.broadcast(facts.select(F.col("source").alias("_of"), F.col("shards").alias("_n")))
    x = x.join(shards, F.col("_source").eqNullSafe(F.col("_of"))).withColumn("_at", shard_of(F.col("_id"), F.col("_n"), seed)).withColumn("_order", order_of(F.col("_id"), seed))
    x = x.join(F.broadcast(cuts), F.col("_source").eqNullSafe(F.col("_of_cut")) & (F.col("_at") == F.col("_shard")))
    first = F.col("_cut").isNotNull() & (F.struct("_order", "_id") <= F.struct("_cut", "_cut_id"))
    extra = F.when(first | ((F.col("_order") == F.col("_more")) & F.col("_id").eqNullSafe(F.col("_more_id"))), 1).otherwise(0)
    return x.select("_row", F.explode(F.array_repeat(F.lit(1), F.col("_times").cast("int") + extra)).alias("_copy")).select("_row.*")
