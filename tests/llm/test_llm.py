"""Each operator against a brute-force version, a round trip, or held-out accuracy; and defined edge cases."""

import hashlib
import zlib
from collections import Counter, defaultdict

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from cohesion.llm import bitsliced, dartmin, fingerprints, hostsuffix, idpacking, langid, licenses, mixing, packing, quality, queries
from cohesion.llm.common import tokenizer

EDGE = [(1, "", "en", "a"), (2, None, None, None), (3, "one two three", "en", "a"), (3, "one two three", "en", "a"), (4, "x " * 30_000, "en", "b"), (5, "12 .. !!", "fr", "a")]


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet").toPandas().sort_values("doc_id")


@pytest.fixture(scope="module")
def edge(spark):
    return spark.createDataFrame(EDGE, "doc_id long, text string, lang string, source string").selectExpr("*", "1 AS score", "2 AS rep", "3 AS sig", "'z' AS held_out")


def ids(text, end):
    return [*tokenizer().encode(text or "", add_special_tokens=False).ids, end]


def crc(x):
    return zlib.crc32(np.asarray(x, "<u4").tobytes())


def test_packing(spark, sf, docs, edge):
    for df, rows in ((spark.read.parquet(f"{sf}/documents.parquet"), list(zip(docs.doc_id, docs.text))), (edge, [(r[0], r[1]) for r in EDGE])):
        got = packing.pack(df).toPandas()
        want = Counter()
        for d, t in rows:
            x = ids(t, 1)
            want.update((d, s, len(x[s : s + 2048]), crc(x[s : s + 2048]), len(x)) for s in range(0, len(x), 2048))
        assert Counter(got[["doc_id", "start", "length", "ids_crc32", "doc_tokens"]].itertuples(index=False, name=None)) == want
        for _, g in got.sort_values("offset").groupby("sequence_id"):
            assert g.offset.tolist() == [0, *g.length.cumsum().tolist()[:-1]] and g.length.sum() <= 2048
    got = packing.pack(spark.read.parquet(f"{sf}/documents.parquet")).toPandas()
    assert got.groupby("sequence_id").window.first().sum() < 1.05 * got.length.sum()


def test_squares_choice():
    """Every choice has the smallest sum of squares that any level allows."""
    rng, p = np.random.default_rng(0), packing.SquaresPacker(16)
    for size in rng.integers(1, 17, 400):
        before = p.counts.copy()
        options = []
        for level in range(0, 17 - size):
            if level == 0 or before[level]:
                c = before.copy()
                c[level] -= level > 0
                c[level + size] += level + size < 16
                options.append(int((c[1:16] ** 2).sum()))
        p.place(int(size))
        assert int((p.counts[1:16] ** 2).sum()) == min(options)


def test_fingerprints(spark, docs, edge):
    def brute(rows):
        rows = sorted(rows, key=lambda r: -r[0])
        out = {}
        for (d, t), (_, n) in zip(rows, rows[1:] + rows[:1]):
            cut = len(t) // 3
            out[d] = (len(t), hashlib.sha256((t[: len(t) - cut] + n[:cut]).encode()).hexdigest(), float(fingerprints.canonical(t) == fingerprints.canonical(n)))
        return out

    frame = spark.createDataFrame(docs[["doc_id", "text"]]).repartition(5)
    got = fingerprints.fingerprint(frame).toPandas()
    want = brute(list(zip(docs.doc_id.tolist(), docs.text)))
    assert {r.doc_id: (r.n_chars, r.edited_sha256, r.near_next) for r in got.itertuples()} == want
    text = docs.set_index("doc_id").text.map(fingerprints.canonical)
    assert got.fingerprint.nunique() == text.nunique()
    assert fingerprints.fingerprint(edge).count() == len(EDGE)
    assert fingerprints.fingerprint(edge.limit(0)).count() == 0
    assert fingerprints.fingerprint(edge.limit(1)).count() == 1


def test_mixing(spark, sf, edge):
    got = queries.op3_mixing(spark, sf).toPandas()
    assert len(got) == 1000 and (got.taken <= 2 * got["size"]).all()
    by = got.groupby("source").agg(taken=("taken", "sum"), target=("target", "first"), size=("size", "sum"))
    assert (abs(by.taken - by.target) <= 0.01 * by.target + 5).all()
    assert abs(by.target.sum() - 1.5 * got["size"].sum()) < 1
    again = queries.op3_mixing(spark, sf).toPandas()
    assert again.sort_values("doc_id").taken.tolist() == got.sort_values("doc_id").taken.tolist()
    assert mixing.mix(edge).count() == len(EDGE) and mixing.mix(edge.limit(0)).count() == 0


def test_sainte_lague():
    assert mixing.sainte_lague(np.array([53, 24, 23]), 7).tolist() == [3, 2, 2]
    assert mixing.targets([10, 100, 100], [3, 1, 2]) == [20.0, 295 / 3, 590 / 3]
    rng = np.random.default_rng(1)
    for _ in range(50):
        w, n = rng.integers(1, 1000, 6), int(rng.integers(1, 300))
        seats = np.zeros(6, int)
        for _ in range(n):
            seats[int(np.argmax(w / (2 * seats + 1)))] += 1
        assert mixing.sainte_lague(w, n).tolist() == seats.tolist()


def test_mixing_keeps_a_small_source(spark):
    """A source's share does not fall to nothing beside a source that is large for the number of blocks."""
    rows = [(i, "w " * 1000, "large") for i in range(400)] + [(1000 + i, "w " * 50, "small") for i in range(8)]
    got = mixing.mix(spark.createDataFrame(rows, "doc_id long, text string, source string"), blocks=100).toPandas()
    by = got.groupby("source").agg(taken=("taken", "sum"), target=("target", "first"))
    assert (abs(by.taken - by.target) <= 0.01 * by.target + 1).all() and by.taken["small"] > 0
    # one seat each for many small wants: more than one seat below the large one's exact share
    assert mixing.sainte_lague(np.array([1000.0, *[0.6] * 100]), 1060).tolist() == [960] + [1] * 100


def test_mixture_meets_targets_by_whole_documents(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    target = {r.source: (r.target, r.source_size) for r in mixing.mix(docs).select("source", "target", "source_size").distinct().collect()}
    words = {r.source: r.n for r in corpus_pipeline.mixed(spark, docs, sf).groupBy("source").agg(F.sum(F.regexp_count("text", F.lit(mixing.WORDS))).alias("n")).collect()}
    for source, (goal, _) in target.items():
        assert abs(words.get(source, 0) - goal) <= 0.01 * goal + 10, source


def test_topk(spark, sf):
    e = spark.read.parquet(f"{sf}/embeddings.parquet").toPandas().sort_values("vec_id")
    x = np.floor(np.stack(e.embedding).astype(float) * 256).astype(int)
    want = []
    for q in np.flatnonzero(e.vec_id % 50 == 0):
        s = x @ x[q]
        order = sorted((i for i in range(len(x)) if i != q), key=lambda i: (-s[i], e.vec_id.iloc[i]))[:5]
        want += [(e.vec_id.iloc[q], r + 1, e.vec_id.iloc[i], s[i]) for r, i in enumerate(order)]
    for rows in (16384, 70):
        got = bitsliced.search(spark.read.parquet(f"{sf}/embeddings.parquet"), block_rows=rows, block_queries=4)
        assert sorted(tuple(r) for r in got.collect()) == sorted(want)
    odd = spark.createDataFrame([(0, [1.0, 2.0]), (1, [1.0, None]), (2, [float("nan"), 1.0]), (3, None), (4, [1.0, 2.0]), (5, [0.5, 0.5]), (6, [1.0]), (50, [1.0, 2.0]), (None, [1.0, 1.0])], "vec_id long, embedding array<float>")
    got = sorted(tuple(r) for r in bitsliced.search(odd).collect())
    assert [r[:3] for r in got] == [(0, 1, 4), (0, 2, 50), (0, 3, 5), (50, 1, 0), (50, 2, 4), (50, 3, 5)]
    assert bitsliced.search(odd.limit(0)).count() == 0


def test_licenses(spark, sf, docs, edge):
    rows, idf, other = licenses.weights(licenses.TEMPLATES)
    import re

    def best(text):
        found = []
        for line in re.split(r"\r\n|[\n\x0b\f\r\x85  ]", text or ""):
            c = Counter(re.findall(licenses.TERM, line.lower()))
            norm = sum((n * idf.get(t, other)) ** 2 for t, n in c.items()) ** 0.5
            dots = defaultdict(float)
            for name, t, w in rows:
                dots[name] += c[t] * idf[t] * w
            found += [(-round(v / norm, 9), k) for k, v in dots.items() if norm and v / norm >= 0.6]
        return min(found, default=(0, None))[1]

    want = {d: best(t) for d, t in zip(docs.doc_id, docs.text)}
    got = {r.doc_id: r.license for r in queries.op5_licenses(spark, sf).where("origin <> 'folder'").collect()}
    assert got == {d: want[d] for d in got} and sum(v is not None for v in got.values()) == sum(v is not None for v in want.values()) > 10
    tree = [("r/LICENSE", "Released under the MIT License."), ("r/a/b/x.py", "pass"), ("r/a/LICENSE", "Licensed under CC BY-NC 4.0."), ("r/c/y.py", None), ("s/z.py", ""), ("r/a/w.py", "x\n# Licensed under the Apache License, Version 2.0\n"), (None, "a")]
    got = {r.path: (r.license, r.origin, r.license_folder) for r in licenses.scan(spark.createDataFrame(tree, "path string, text string")).collect()}
    assert got["r/a/b/x.py"] == ("CC-BY-NC-4.0", "folder", "r/a") and got["r/c/y.py"] == ("MIT", "folder", "r")
    assert got["s/z.py"] == (None, "none", None) and got["r/a/w.py"] == ("Apache-2.0", "header", None) and got[None][1] == "none"


def test_license_lines_of_other_wording(spark):
    """Lines that reach the cosine by any of a template's terms, and templates given by the caller."""
    want = {
        "CC-BY-SA 4.0": "CC-BY-SA-4.0",
        "CC-BY-NC 4.0": "CC-BY-NC-4.0",
        "CC-BY 4.0": "CC-BY-4.0",
        "# This Source Code Form is subject to the terms of the Mozilla Public": "MPL-2.0",
        "This work is under the GNU General Public": "GPL-3.0",
        "under the Apache 2.0": "Apache-2.0",
        "The code of the public library": None,
    }
    files = spark.createDataFrame([(f"d/{i}", f"first line\n{line}\nlast") for i, line in enumerate(want)], "path string, text string")
    got = {r.path: r.license for r in licenses.scan(files).collect()}
    assert got == {f"d/{i}": name for i, name in enumerate(want.values())}
    own = {"Own": "Free for any use by anyone", "Other": "All rights are kept"}
    files = spark.createDataFrame([("a", "free for any use"), ("b", "rights are kept"), ("c", "nothing")], "path string, text string")
    assert {r.path: r.license for r in licenses.direct(files, own).collect()} == {"a": "Own", "b": "Other"}
    # no set of terms without a needed one reaches the threshold
    rows, _, _ = licenses.weights(licenses.TEMPLATES)
    need = licenses.needed(rows, 0.6)
    for name in licenses.TEMPLATES:
        assert sum(w * w for k, t, w in rows if k == name and t not in need) ** 0.5 < 0.6


def test_langid(spark, sf, docs, edge):
    got = queries.op6_langid(spark, sf).toPandas().merge(docs, on="doc_id")
    test = got[got.held_out & got.lang.notna()]
    assert len(got) == 1000 and (test.lang == test.lang_pred).mean() > 0.97 and got.score.between(0, 1).all()
    out = {r.doc_id: r.lang_pred for r in langid.identify(edge).collect()}
    assert out[1] == out[2] == out[5] == "und" and out[3] in ("en", "fr")
    assert langid.identify(edge.limit(0)).count() == 0


def test_profile_is_a_bundle_of_bound_letters():
    p = langid.Profiles(dims=64)
    a, b, c = (p.letter_vector(ord(x)) for x in "abc")
    z = p.letter_vector(0)
    raw = z * np.roll(a, 1) * np.roll(b, 2) + a * np.roll(b, 1) * np.roll(c, 2) + b * np.roll(c, 1) * np.roll(z, 2)
    assert np.allclose(p.vector("abc"), raw / np.linalg.norm(raw))


def test_quality(spark, sf, edge):
    got = queries.op7_quality(spark, sf).toPandas()
    labels = spark.read.parquet(f"{sf}/labels.parquet").toPandas()
    test = got.merge(labels, on="doc_id")
    test = test[test.held_out]
    assert len(got) == 1000 and (test.predicted == test.quality).mean() > 0.95
    labels = spark.createDataFrame([(1, 1), (3, 0), (9, None)], "doc_id long, quality int")
    assert quality.classify(edge, labels).count() == len(EDGE)
    assert quality.classify(edge, labels.limit(0)).where("score between 0 and 1").count() == len(EDGE)
    assert quality.classify(edge.limit(0), labels).count() == 0


def test_idpacking(spark, sf, docs, edge):
    for df, rows in ((spark.read.parquet(f"{sf}/documents.parquet").repartition(4), list(zip(docs.doc_id.tolist(), docs.text))), (edge, sorted(((r[0], r[1]) for r in EDGE), key=lambda r: r[0]))):
        want, at = [], 0
        for d, t in rows:
            x = ids(t, 2)
            want.append((d, at, len(x), crc(x)))
            at += len(x)
        assert sorted(tuple(r) for r in idpacking.round_trip(df, block_ids=5000).collect()) == sorted(want)
    x = np.arange(1000, dtype=np.uint32) * 37 % 2**13
    data = idpacking.pack_bits(x, 13)
    assert len(data) == 1625 and (idpacking.unpack_bits(data, 13, 501, 77) == x[501:578]).all()
    assert idpacking.round_trip(edge.limit(0)).count() == 0


def test_dartmin(spark, docs, edge):
    """Classes against all pairs of weighted likeness 0.8: a run that occurs n times counts n times."""
    frame = docs[docs.text.notna()]
    sets = {d: {c for x, n in zip(*map(np.ndarray.tolist, dartmin.shingles(t))) for c in zip([x] * n, range(n))} for d, t in zip(frame.doc_id.tolist(), frame.text)}
    at = defaultdict(list)
    for d, s in sets.items():
        for x in s:
            at[x].append(d)
    shared = Counter((a, b) for m in at.values() for i, a in enumerate(m) for b in m[i + 1 :])
    parent = {d: d for d in sets}

    def root(d):
        while parent[d] != d:
            d = parent[d]
        return d

    for (a, b), n in shared.items():
        if n / (len(sets[a]) + len(sets[b]) - n) >= 0.8:
            a, b = sorted((root(a), root(b)))
            parent[b] = a
    got = {r.doc_id: r.class_id for r in dartmin.near_duplicates(spark.createDataFrame(docs)).collect()}
    assert got == {d: root(d) for d in got} and len(got) == len(docs)
    got = sorted((r.doc_id, r.class_id) for r in dartmin.near_duplicates(edge).collect())
    assert got == [(d, d) for d in (1, 2, 3, 3, 4, 5)]
    assert dartmin.near_duplicates(edge.limit(0)).count() == 0
    assert dartmin.keep_one(edge).count() == 5
    assert dartmin.keep_one(edge).columns == edge.columns


def test_dartmin_link_of_an_inner_member(spark):
    """The last text of a family is near one inner member only, which resembles every head of their buckets."""
    rng, rows = np.random.default_rng(11), []
    for family in range(20):
        inner = [f"w{i}" for i in rng.integers(0, 10**12, 200)]

        def edited(places):
            x = list(inner)
            for p in places:
                x[p] = f"y{rng.integers(0, 10**12)}"
            return " ".join(x)

        texts = [edited([int(p)]) for p in rng.integers(5, 195, 60)]
        texts[30] = " ".join(inner)
        rows += [(1000 * family + i, x) for i, x in enumerate([*texts, edited((20, 70, 120, 170))])]
    got = {r.doc_id: r.class_id for r in dartmin.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string").repartition(8)).collect()}
    assert got == {d: d - d % 1000 for d, _ in rows}


def test_dart_likeness():
    """Agreement of signatures is near the weighted Jaccard likeness."""
    rng = np.random.default_rng(3)
    ids = rng.integers(0, 2**63, 300).astype(np.uint64)
    a, b = rng.uniform(0.1, 3, 300), rng.uniform(0.1, 3, 300)
    a[:40], b[250:] = 0, 0
    pick = lambda w: dartmin.signature(ids[w > 0], w[w > 0], 2000)
    assert abs(np.mean(pick(a) == pick(b)) - np.minimum(a, b).sum() / np.maximum(a, b).sum()) < 0.04
    assert (dartmin.signature(ids, np.ones(300)) == dartmin.signature(ids)).all()


def test_pages(spark, sf):
    got = queries.op10_hosttext(spark, sf).toPandas()
    assert len(got) == 250 and (got.n_chars == got.text.str.len()).all() and (got.n_chars > 0).all()
    page = "<html><body><nav>menu</nav><!-- <p>no</p> --><article><h1>A &amp; B</h1><script>var t='</p>';</script><p>one\n two<br>three<p>four<div class='ad'>buy</div><section id=comments><p>me</p></section></article><footer>f</footer>"
    assert [t for t, a in hostsuffix.blocks(page) if a] == ["A & B", "one two three", "four"]
    note = "We use these words on each page of the host so that they are seen as boilerplate by every reader of it"
    rows = [(i, "http://h/a", f"<body><p>{note}</p><p>Own text number {i} with some words</p></body>") for i in range(5)] + [(9, None, None), (10, "", "")]
    got = {r.page_id: r.text for r in hostsuffix.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got == {i: f"Own text number {i} with some words" for i in range(5)} | {9: "", 10: ""}
    assert hostsuffix.extract(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_pages_with_an_article(spark):
    """Repeats inside articles go, comments marked up as articles go, text beside an article stays."""
    note = "Read all the other parts of this long series of ours on the page that lists them by year and by month"
    page = "<body><article><h1>Title {0}</h1><p>" + note + "</p><p>Body of text number {0}</p></article><article class='comment'><p>Nice {0}</p></article><div><p>More main text {0}</p></div></body>"
    rows = [(i, "http://h/a", page.format(i)) for i in range(5)]
    got = {r.page_id: r.text for r in hostsuffix.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got == {i: f"Title {i}\nBody of text number {i}\nMore main text {i}" for i in range(5)}


def test_pages_of_a_hot_host(spark):
    """A notice on few of a host's many pages is found, though no part of the host holds it often; two pages are too few."""
    few, two = (f"This {w} notice stands on some pages of the host only and says nothing that a reader of the page would need" for w in ("first", "second"))
    page = lambda i: f"<p>Own words {i}</p>" + (f"<p>{few}</p>" if i % 500 == 0 else f"<p>{two}</p>" if i in (7, 8) else "")
    rows = [(i, "http://h/a", page(i)) for i in range(2500)] + [(3000 + i, "http://other/a", page(7)) for i in range(5)]
    got = {r.page_id: r.text for r in hostsuffix.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got == {i: f"Own words {i}" + (f"\n{two}" if i in (7, 8) else "") for i in range(2500)} | {3000 + i: f"Own words 7\n{two}" for i in range(5)}


def test_pipeline(spark, sf):
    import corpus_pipeline

    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet").toPandas()
    columns = docs.columns
    for (_, stage), least in zip(corpus_pipeline.STAGES[:-1], (0.8, 0.95, 0.7, 0.5)):
        before = docs.count()
        docs = corpus_pipeline.settle(stage(spark, docs, sf))
        assert docs.columns == columns and docs.count() >= least * before
    out = corpus_pipeline.run(spark, sf).toPandas()
    assert set(out.doc_id) == {r.doc_id for r in docs.select("doc_id").collect()}
    bad = set(labels[labels.quality == 0].doc_id)
    assert len(bad & set(out.doc_id)) < 0.1 * len(bad)
