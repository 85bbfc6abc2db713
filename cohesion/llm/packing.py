"""Sum-of-squares online packing of token pieces into windows of fixed length.

Each document becomes whole windows plus one rest. Pieces are dealt to shards by hash (so a hot source
spreads evenly); inside a shard every piece goes to the fill level whose choice makes the sum of squared
counts of partially filled windows smallest. The state is one count per level, so memory is bounded.

Null text counts as empty (the end id only); repeated rows are packed each on its own; empty tables give
no rows; other columns are ignored.
"""

from __future__ import annotations

import zlib

import numpy as np
import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import FRAME_BYTES, VOCABULARY, apply_frames, encode, map_frames, plain_ids

PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"
PACKED = PIECES + ", sequence_id long, offset long, window long"


class SquaresPacker:
    """Places piece lengths one at a time; open windows are stacks by fill level."""

    def __init__(self, capacity: int, first_id: int = 0):
        self.capacity, self.next_id = capacity, first_id
        self.counts = np.zeros(capacity + 1, dtype=np.int64)
        self.open: list[list[int]] = [[] for _ in range(capacity + 1)]

    def place(self, length: int) -> tuple[int, int]:
        """(sequence id, offset) of a piece of 1..capacity ids; ties go to the fullest level."""
        cap, n = self.capacity, self.counts
        if not 1 <= length <= cap:
            raise ValueError(f"piece of {length} ids does not fit a window of {cap}")
        level, best = 0, 2 * n[length] + 1 if length < cap else 0
        held = np.flatnonzero(n[1 : cap - length + 1]) + 1
        if len(held):
            after = held + length
            change = 2 * (np.where(after == cap, 0, n[after]) - n[held]) + np.where(after == cap, 1, 2)
            # the last of the smallest is the fullest window
            at = len(change) - 1 - int(np.argmin(change[::-1]))
            if change[at] <= best:
                level = int(held[at])
        if level:
            seq = self.open[level].pop()
            n[level] -= 1
        else:
            seq, self.next_id = self.next_id, self.next_id + 1
        if (to := level + length) < cap:
            self.open[to].append(seq)
            n[to] += 1
        return seq, level


def pieces(docs: DataFrame, capacity: int = 2048, end_id: int = 1, vocabulary: str = VOCABULARY, room: int = 400_000) -> DataFrame:
    """One row per piece: whole windows and the rest of each document; `turn` numbers the pieces of a task; room: words that a worker remembers."""
    end = np.array([end_id], "<u4")

    def run(frames):
        turn = 0
        for f in frames:
            rows = []
            for doc_id, ids in zip(plain_ids(f["doc_id"]), encode(f["text"], vocabulary, room=room)):
                arr = np.concatenate([ids, end])
                for s in range(0, len(arr), capacity):
                    part = arr[s : s + capacity]
                    rows.append((doc_id, s, len(part), zlib.crc32(part.tobytes()), len(arr), turn))
                    turn += 1
            out = pd.DataFrame(rows, columns=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "turn"])
            yield out.assign(doc_id=pd.array([r[0] for r in rows], "Int64"), task=TaskContext.get().partitionId())

    return map_frames(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), run, PIECES + ", turn long, task int", FRAME_BYTES)


def pack(docs: DataFrame, capacity: int = 2048, end_id: int = 1, vocabulary: str = VOCABULARY, shard_pieces: int = 16384, room: int = 400_000) -> DataFrame:
    """Pieces with their sequence and offset; window is the padded length of the sequence (its own when that is a power of two)."""
    size = docs.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(F.octet_length("text")), F.lit(0)).alias("b")).first()
    shards = max(1, -(-(size["n"] + size["b"] // (2 * capacity)) // shard_pieces))

    def place(key, f: pd.DataFrame) -> pd.DataFrame:
        f = f.sort_values(["doc_id", "start", "ids_crc32"], kind="stable", na_position="first")
        packer = SquaresPacker(capacity, int(key[0]) << 32)
        got = [packer.place(int(x)) for x in f["length"]]
        f = f.assign(sequence_id=[x[0] for x in got], offset=[x[1] for x in got])
        used = f.groupby("sequence_id")["length"].transform("sum").to_numpy(dtype=np.int64)
        f["window"] = np.where(used & (used - 1), capacity, used)
        return f

    # a piece's shard depends on its task and turn too, so repeats of one piece spread like others
    dealt = pieces(docs, capacity, end_id, vocabulary, room).withColumn("shard", F.pmod(F.xxhash64("doc_id", "start", "task", "turn"), F.lit(shards))).drop("task", "turn")
    return apply_frames(dealt.groupBy("shard"), place, PACKED)
