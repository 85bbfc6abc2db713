"""Generalised additive quality model with pairwise interactions.

Features of the text are binned; shallow trees, boosted in turn feature by feature, add up to one lookup table
per feature; then trees with one cut on each axis add up to tables for the strongest pairs. A score is a sum
of table entries through the logistic function.

Null text counts as empty and is scored like it. Null quality labels are ignored, repeated labels of an id count once by their
smallest value. Without both classes the score is the constant smoothed rate. About `fit_rows` labelled rows are used. Columns other than doc_id
and text are not read, so their names cannot clash.
"""

from __future__ import annotations

from collections import Counter

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import FRAME_BYTES, crc_mod, give_back, map_frames, pieces_of, plain_ids

NAMES = ["chars", "words", "word_length", "letters", "upper", "digits", "marks", "distinct", "repeats", "top_word", "bare_marks", "mark_ends", "line_words", "stops"]
_KIND: list = []


def kinds() -> np.ndarray:
    """Per code point: 1 letter, 3 upper-case letter, 4 digit, 8 space, 0 another mark."""
    if not _KIND:
        kind = lambda x: (1 if x.isalpha() else 0) + (2 if x.isupper() else 0) + (4 if x.isdigit() else 0) + (8 if x.isspace() else 0)
        _KIND.append(np.fromiter((kind(chr(i)) for i in range(0x110000)), np.uint8, 0x110000))
    return _KIND[0]


def features(text: str | None) -> list[float]:
    text = text or ""
    words = text.split()
    k = kinds()[np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4")]
    c, n = max(1, len(text)), max(1, len(words))
    alpha = int(np.count_nonzero(k & 1))
    plain = ".,;:?'\"-"
    return [
        np.log1p(len(text)), np.log1p(len(words)), sum(map(len, words)) / n, alpha / c, np.count_nonzero(k & 2) / max(1, alpha), np.count_nonzero(k & 4) / c,
        np.count_nonzero(k == 0) / c, len(set(words)) / n**0.8, sum(a == b for a, b in zip(words, words[1:])) / n, max(Counter(words).values(), default=0) / n,
        sum(1 for w in words if len(w) == 1 and not w.isalnum()) / n, sum(1 for w in words if not w[-1].isalnum() and w[-1] not in plain) / n, n / (1 + text.count("\n")), text.count(".") / n,
    ]


def _leaves(g: np.ndarray, h: np.ndarray, ridge: float) -> np.ndarray:
    """Values of a tree with up to four leaves over ordered bins."""

    def cut(a, b):
        cg, ch = g[a:b].cumsum(), h[a:b].cumsum()
        if b - a < 2:
            return None
        left, right = cg[:-1] ** 2 / (ch[:-1] + ridge), (cg[-1] - cg[:-1]) ** 2 / (ch[-1] - ch[:-1] + ridge)
        return a + 1 + int(np.argmax(left + right))

    edges = [0, len(g)]
    if (m := cut(0, len(g))) is not None:
        edges = sorted({0, m, len(g), *(e for e in (cut(0, m), cut(m, len(g))) if e)})
    out = np.empty(len(g))
    for a, b in zip(edges, edges[1:]):
        out[a:b] = g[a:b].sum() / (h[a:b].sum() + ridge)
    return out


def _quadrants(g: np.ndarray, h: np.ndarray, ridge: float) -> tuple[np.ndarray, float]:
    """The best tree with one cut on each axis, and its gain."""
    G, H = g.cumsum(0).cumsum(1), h.cumsum(0).cumsum(1)

    def parts(T):
        a = T[:-1, :-1]
        b, c = T[:-1, -1:] - a, T[-1:, :-1] - a
        return a, b, c, T[-1, -1] - a - b - c

    pg, ph = parts(G), parts(H)
    gain = sum(x**2 / (y + ridge) for x, y in zip(pg, ph))
    i, j = np.unravel_index(int(np.argmax(gain)), gain.shape)
    v = [x[i, j] / (y[i, j] + ridge) for x, y in zip(pg, ph)]
    out = np.empty_like(g)
    out[: i + 1, : j + 1], out[: i + 1, j + 1 :], out[i + 1 :, : j + 1], out[i + 1 :, j + 1 :] = v
    return out, float(gain[i, j])


def train(x: np.ndarray, y: np.ndarray, bins: int = 32, coarse: int = 8, rounds: int = 120, pairs: int = 6, pair_rounds: int = 40, rate: float = 0.15, ridge: float = 5.0) -> dict:
    base = float(np.log((y.sum() + 1) / (len(y) - y.sum() + 1)))
    model = {"base": base, "edges": [], "tables": [], "pairs": []}
    if len(y) == 0 or y.min() == y.max():
        return model
    model["edges"] = [np.unique(np.quantile(c, np.linspace(0, 1, bins + 1)[1:-1])) for c in x.T]
    at = [np.searchsorted(e, c, side="right") for e, c in zip(model["edges"], x.T)]
    model["tables"] = [np.zeros(len(e) + 1) for e in model["edges"]]
    f = np.full(len(y), base)

    def slopes():
        p = 1 / (1 + np.exp(-f))
        return y - p, p * (1 - p)

    for _ in range(rounds):
        for t, b in zip(model["tables"], at):
            r, w = slopes()
            step = rate * _leaves(np.bincount(b, r, len(t)), np.bincount(b, w, len(t)), ridge)
            t += step
            f += step[b]
    small = [np.unique(np.quantile(c, np.linspace(0, 1, coarse + 1)[1:-1])) for c in x.T]
    sat = [np.searchsorted(e, c, side="right") for e, c in zip(small, x.T)]

    def grids(i, j, r, w):
        shape = (len(small[i]) + 1, len(small[j]) + 1)
        key = sat[i] * shape[1] + sat[j]
        return key, *(np.bincount(key, v, shape[0] * shape[1]).reshape(shape) for v in (r, w))

    r, w = slopes()
    ranked = sorted(((_quadrants(*grids(i, j, r, w)[1:], ridge)[1], i, j) for i in range(x.shape[1]) for j in range(i) if len(small[i]) and len(small[j])), reverse=True)
    model["pairs"] = [[i, j, small[i], small[j], np.zeros((len(small[i]) + 1, len(small[j]) + 1))] for _, i, j in ranked[:pairs]]
    for _ in range(pair_rounds):
        for i, j, _, _, t in model["pairs"]:
            key, g, h = grids(i, j, *slopes())
            step = rate * _quadrants(g, h, ridge)[0]
            t += step
            f += step.ravel()[key]
    return model


def score(model: dict, x: np.ndarray) -> np.ndarray:
    f = np.full(len(x), model["base"])
    for k, (e, t) in enumerate(zip(model["edges"], model["tables"])):
        f += t[np.searchsorted(e, x[:, k], side="right")]
    for i, j, ei, ej, t in model["pairs"]:
        f += t[np.searchsorted(ei, x[:, i], side="right"), np.searchsorted(ej, x[:, j], side="right")]
    return 1 / (1 + np.exp(-f))


def matrix(texts) -> np.ndarray:
    rows = [features(t if isinstance(t, str) else None) for t in texts]
    return np.array(rows, float) if rows else np.zeros((0, len(NAMES)))


def fit(docs: DataFrame, labels: DataFrame, fit_rows: int = 20_000) -> dict:
    """Learns from documents (doc_id, text) and labels (doc_id, quality)."""
    y = labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull()).groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.min("quality").alias("y"))
    share = min(1.0, fit_rows / max(1, y.count()))
    y = y.where(F.pmod(F.xxhash64("doc_id", F.lit(5)), F.lit(1 << 20)) < int(share * (1 << 20)))
    # about fit_rows rows, so they may be broadcast
    some = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(y.limit(2 * fit_rows)), "doc_id")

    def run(frames):
        for f in frames:
            yield pd.DataFrame({"doc_id": f["doc_id"], "y": f["y"].astype("Int64"), "x": list(matrix(f["text"]))})

    rows = map_frames(some, run, "doc_id long, y long, x array<double>").orderBy("doc_id", "y", "x").limit(2 * fit_rows).toPandas()
    x = np.stack(rows["x"].to_numpy()) if len(rows) else np.zeros((0, len(NAMES)))
    return train(x, (rows["y"].to_numpy() > 0).astype(float))


def apply(docs: DataFrame, model: dict) -> DataFrame:
    """doc_id, held_out, score, predicted of every row."""

    def run(frames):
        for f in frames:
            s = score(model, matrix(f["text"]))
            yield pd.DataFrame({"doc_id": pd.array(plain_ids(f["doc_id"]), "Int64"), "held_out": f["held_out"], "score": s, "predicted": (s >= 0.5).astype(np.int32)})

    x = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).withColumn("held_out", crc_mod(F.col("doc_id"), 3) == 1)
    return map_frames(x, run, "doc_id long, held_out boolean, score double, predicted int")


def keep_good(docs: DataFrame, model: dict, least: float = 0.5) -> DataFrame:
    """Rows of docs whose text scores at least `least`, whole and with all their columns."""

    def run(batches):
        for b in (p for whole in batches for p in pieces_of(whole, FRAME_BYTES)):
            yield b.filter(pa.array(score(model, matrix(b.column("text").to_pylist())) >= least))
        give_back()

    return docs.mapInArrow(run, docs.schema)


def classify(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """Learns from labels whose crc32 of the id modulo 3 is not 1, scores every row."""
    return apply(docs, fit(docs, labels.where(crc_mod(F.col("doc_id"), 3) != 1), **options))
