"""Hyperdimensional language profiles.

Each letter has a random +-1 vector. An n-gram vector binds its letters' vectors, each rotated by its place;
a document bundles its n-grams' vectors; a language prototype bundles its documents' unit vectors. The
prediction is the prototype with the highest cosine, after the prototypes' mean is taken away.

Null text, or text without a letter, is `und` with score 0; a table without labels predicts `und` for all.
Rows with null lang are not learned from. Repeated rows count again; ties go to the first language by code
point. About `fit_rows` rows, chosen by hash of the id, are used for learning.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import FRAME_BYTES, crc_mod, give_back, map_frames, pieces_of, plain_ids

_ALPHA: list = []


def letters() -> np.ndarray:
    """Whether each code point is a letter."""
    if not _ALPHA:
        _ALPHA.append(np.fromiter((chr(i).isalpha() for i in range(0x110000)), bool, 0x110000))
    return _ALPHA[0]


class Profiles:
    """Turns texts into unit hypervectors; the table of n-gram vectors is a cache of bounded size."""

    STEP = 6_000  # n-grams of a text that are added at once

    def __init__(self, dims: int = 512, n: int = 3, seed: int = 17, cache: int = 12_000):
        self.dims, self.n, self.seed, self.cache = dims, n, seed, cache
        self.letter: dict[int, np.ndarray] = {}
        self.row: dict[int, int] = {}
        # one table for all texts, of which only the rows in use take memory; it never grows by copies
        self.table = np.empty((cache + self.STEP, dims), np.float32)

    def clear(self):
        self.row = {}

    def letter_vector(self, code: int) -> np.ndarray:
        if code not in self.letter:
            self.letter[code] = np.random.default_rng([self.seed, code]).choice(np.array([-1, 1], np.float32), self.dims)
        return self.letter[code]

    def gram_row(self, gram: int) -> int:
        at = self.row.get(gram)
        if at is None:
            at = self.row[gram] = len(self.row)
            v = np.ones(self.dims, np.float32)
            for place in range(self.n):
                v = v * np.roll(self.letter_vector(gram >> 21 * place & 0x1FFFFF), place)
            self.table[at] = v
        return at

    def grams(self, text: str | None) -> tuple[np.ndarray, np.ndarray] | None:
        codes = np.frombuffer((text or "").lower().encode("utf-32-le", "surrogatepass"), "<u4")
        is_letter = letters()[codes]
        if not is_letter.any():
            return None
        codes = np.where(is_letter, codes, 0).astype(np.uint64)
        codes = np.concatenate([[0], codes, [0]]).astype(np.uint64)
        keep = np.ones(len(codes), bool)
        keep[1:] = (codes[1:] != 0) | (codes[:-1] != 0)
        codes = codes[keep]
        if len(codes) < self.n:
            codes = np.concatenate([codes, np.zeros(self.n - len(codes), np.uint64)])
        m = len(codes) - self.n + 1
        key = np.zeros(m, np.uint64)
        for place in range(self.n):
            key |= codes[place : place + m] << np.uint64(21 * place)
        return np.unique(key, return_counts=True)

    def vector(self, text: str | None) -> np.ndarray | None:
        got = self.grams(text)
        if got is None:
            return None
        out, step = np.zeros(self.dims, np.float32), self.STEP
        for i in range(0, len(got[0]), step):  # a text of many scripts is added in parts
            if len(self.row) + step > 2 * self.cache or len(self.row) > self.cache:
                self.clear()
            rows = [self.gram_row(g) for g in got[0][i : i + step].tolist()]
            out += got[1][i : i + step].astype(np.float32) @ self.table[rows]
        norm = float(np.linalg.norm(out))
        return out / norm if norm else None


def fit(docs: DataFrame, fit_rows: int = 20_000, dims: int = 512, n: int = 3, seed: int = 17) -> dict:
    """Prototypes by language from the labelled rows of docs (columns doc_id, text, lang)."""
    x = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull()).select("text", "lang", F.pmod(F.xxhash64("doc_id", F.lit(11)), F.lit(1 << 20)).alias("h"))
    share = fit_rows / max(1, docs.where(F.col("lang").isNotNull()).count())
    x = x.where(F.col("h") < int(min(1.0, share) * (1 << 20))).select("text", "lang")

    def run(frames):
        p, sums = Profiles(dims, n, seed), {}
        for f in frames:
            for text, lang in zip(f["text"], f["lang"]):
                if (v := p.vector(text)) is not None:
                    sums[lang] = sums.get(lang, 0) + v.astype(np.float64)
        yield pd.DataFrame([(k, i, float(e)) for k, v in sums.items() for i, e in enumerate(v)], columns=["lang", "i", "v"])

    # languages x dims rows; rounded so that the order of addition does not show
    rows = map_frames(x, run, "lang string, i int, v double").groupBy("lang", "i").agg(F.sum(F.round("v", 6).cast("decimal(38,6)")).cast("double").alias("v")).collect()
    names = sorted({r["lang"] for r in rows})
    proto = np.zeros((len(names), dims))
    for r in rows:
        proto[names.index(r["lang"]), r["i"]] = r["v"]
    proto /= np.maximum(np.linalg.norm(proto, axis=1, keepdims=True), 1e-12)
    mean = proto.mean(axis=0) if len(names) > 1 else np.zeros(dims)
    centred = proto - mean
    centred /= np.maximum(np.linalg.norm(centred, axis=1, keepdims=True), 1e-12)
    return {"names": names, "mean": mean.astype(np.float32), "proto": centred.astype(np.float32), "dims": dims, "n": n, "seed": seed}


class Judge:
    """Predicts (language, score) of texts with a model of fit()."""

    def __init__(self, model: dict):
        self.model, self.profiles = model, Profiles(model["dims"], model["n"], model["seed"])

    def __call__(self, text) -> tuple[str, float]:
        m = self.model
        v = self.profiles.vector(text if isinstance(text, str) else None) if m["names"] else None
        if v is None:
            return "und", 0.0
        v = v - m["mean"]
        cos = m["proto"] @ v / max(float(np.linalg.norm(v)), 1e-12)
        best = int(np.argmax(cos))
        return m["names"][best], float(min(1.0, max(0.0, cos[best])))


def predict(docs: DataFrame, model: dict) -> DataFrame:
    """doc_id, held_out, lang_pred, score of every row; other columns than doc_id and text are not read, so their names cannot clash."""

    def run(frames):
        judge = Judge(model)
        for f in frames:
            got = [judge(t) for t in f["text"]]
            yield pd.DataFrame({"doc_id": pd.array(plain_ids(f["doc_id"]), "Int64"), "held_out": f["held_out"], "lang_pred": [g[0] for g in got], "score": [g[1] for g in got]})

    x = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).withColumn("held_out", held_out_id(F.col("doc_id")))
    return map_frames(x, run, "doc_id long, held_out boolean, lang_pred string, score double")


def keep_known(docs: DataFrame, model: dict) -> DataFrame:
    """Rows of docs with a recognised language, whole and with all their columns."""

    def run(batches):
        judge = Judge(model)
        for b in (p for whole in batches for p in pieces_of(whole, FRAME_BYTES)):
            yield b.filter(pa.array([judge(t)[0] != "und" for t in b.column("text").to_pylist()], pa.bool_()))
        give_back()

    return docs.mapInArrow(run, docs.schema)


def held_out_id(doc_id):
    return crc_mod(doc_id, 4) == 2


def held_out(docs: DataFrame):
    return held_out_id(docs["doc_id"])


def identify(docs: DataFrame, **options) -> DataFrame:
    """Learns on rows whose crc32 of the id modulo 4 is not 2, predicts every row."""
    return predict(docs, fit(docs.where(~held_out(docs)), **options))
