"""Main text of pages without the runs of words that repeat across their host.

A page is cut into blocks. Scripts, styles, forms, menus, comments and the like are dropped by their tags and class names. The blocks
that are left form the page's stream of tokens. The streams of a host's pages are concatenated and their suffixes ordered by prefix
doubling, task by task; suffixes that share their first `run` tokens stand together, and the pages of such a group are counted. Groups
meet across tasks by a hash of their tokens, so counts cover the whole host however its pages are dealt out. Only runs whose
smallest half-run (by hash) stands on `distinct` pages can do so themselves; others are never moved.

What repeats on `distinct` distinct pages of a host is boilerplate outside articles. Inside an article it must stand on half of the
host's pages, since texts share passages that are no boilerplate; an article that would keep less than a fifth of its
tokens is a near copy of others and stays whole. A block goes if all its tokens are covered; a block shorter than a run is one run.

Null html counts as empty and gives empty text; null urls make one host; equal pages count as one page when
repeats are counted; repeated rows give equal rows. Counts are added up before they are dealt out, so a hot host or a common
run does not land in one task. Empty tables give no rows. Only page_id, url and html are read, so other columns cannot clash.
"""

from __future__ import annotations

import html as entities
import re

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import FILTER_BITS, Scratch, map_frames, maybe_in, mix64, plain_ids, scratch

GOLD = np.uint64(0x9E3779B97F4A7C15)
# a byte's number and a word's: the sum of its bytes' numbers times the powers of STEP, the odd number that BACK takes back modulo 2^64
ZERO = np.zeros(1, np.uint64)
LETTER = mix64(np.arange(1, 257, dtype=np.uint64) * GOLD)
STEP = 0xD1342543DE82EF95
BACK = pow(STEP, -1, 1 << 64)
_POWERS: list[np.ndarray] = [ZERO, ZERO]

TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*>|<(?P<close>/?)(?P<tag>[a-zA-Z][^\s/>]*)(?P<rest>(?:[^>\"']|\"[^\"]*\"|'[^']*')*)>|(?P<text>[^<]+|<)", re.S)
RAW = {t: re.compile(rf"</{t}\s*>", re.I) for t in ("script", "style", "textarea", "title", "noscript", "template", "iframe")}
# fixed values: tags whose content is never main text, containers that are tracked, tags that end a block
SKIP = frozenset("nav header footer aside form button select svg dialog menu object".split())
BOX = SKIP | frozenset("html body div section article main ul ol dl table figure blockquote".split())
CLOSED = frozenset("li dt dd tr td th".split())  # an open one ends where the next begins
BLOCK = BOX | frozenset("p h1 h2 h3 h4 h5 h6 li dt dd tr td th pre hr figcaption caption address center option thead tbody tfoot".split())
NOISE = re.compile(r"(?:^|[\s_-])(?:ads?|advert\w*|sponsor\w*|promo\w*|cookies?|consent|notice|banner|popup|modal|sidebar|side|menu|nav|navbar|navigation|breadcrumbs?|footer|header|comments?|replies|reply|disqus|share|social|related|newsletter|subscribe|login|search)(?:$|[\s_-])", re.I)
# an article is left out only where a whole class name says that it is not the text
NOT_TEXT = re.compile(r"(?:^|\s)(?:ads?|advert\w*|sponsor\w*|promo\w*|comments?|replies|reply|related)(?:$|\s)", re.I)
NAMED = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
SPACE = re.compile(r"\s+")


def blocks(page: str | None) -> list[tuple[str, bool]]:
    """(text, inside an article) of the blocks that may be main text, in page order."""
    page, out, now = page or "", [], []
    stack: list[tuple[str, bool, bool]] = [("", False, False)]  # tag, skipped, in an article

    def flush():
        if now:
            text = SPACE.sub(" ", entities.unescape("".join(now))).strip()
            now.clear()
            if text and not stack[-1][1]:
                out.append((text, stack[-1][2]))

    at = 0
    while m := TOKEN.match(page, at):
        at = m.end()
        if m["text"]:
            if not stack[-1][1]:
                now.append(m["text"])
            continue
        if not (tag := (m["tag"] or "").lower()):
            continue
        if not m["close"] and tag in RAW:
            end = RAW[tag].search(page, at)
            at = end.end() if end else len(page)
            continue
        if tag == "br":
            now.append(" ")
        elif tag in BLOCK:
            flush()
            if m["close"]:
                for i in range(len(stack) - 1, 0, -1):
                    if stack[i][0] == tag:
                        del stack[i:]
                        break
                continue
            if stack[-1][0] == "p" or (tag in CLOSED and stack[-1][0] == tag):  # left open until here
                stack.pop()
            if m["rest"].endswith("/"):
                continue
            top = stack[-1]
            noise = tag not in ("html", "body", "main") and any((NOT_TEXT if tag == "article" else NOISE).search(" ".join(filter(None, x))) for x in NAMED.findall(m["rest"]))
            if tag in BOX:
                skip = tag in SKIP and not (tag == "header" and top[2])  # an article's own header holds its title
                stack.append((tag, top[1] or skip or noise, top[2] or tag in ("article", "main")))
            elif noise:
                stack.append((tag, True, top[2]))
    flush()
    return out


def _powers(base: int, n: int) -> np.ndarray:
    return np.cumprod(np.concatenate([[np.uint64(1)], np.full(n - 1, base, np.uint64)]), dtype=np.uint64)


def word_hashes(text: bytes) -> np.ndarray:
    """Hashes of the words of a text of words with one blank between, all at once from running sums over its bytes."""
    if not text:
        return np.empty(0, np.uint64)
    if len(text) > len(_POWERS[0]):
        _POWERS[:] = _powers(STEP, 2 * len(text)), _powers(BACK, 2 * len(text))
    up, down = _POWERS
    data = np.frombuffer(text, np.uint8)
    total = np.concatenate([ZERO, (LETTER[data] * up[: len(data)]).cumsum(dtype=np.uint64)])
    gaps = np.flatnonzero(data == 32)
    first, last = np.concatenate([[0], gaps + 1]), np.concatenate([gaps, [len(data)]])
    return mix64((total[last] - total[first]) * down[first])


def window_hashes(x: np.ndarray, size: int, host: int) -> np.ndarray:
    """Hashes, together with the host, of all runs of `size` words, by first word."""
    n = max(0, len(x) - size + 1)
    out, have, part, step, by, shift = x[:0], 0, x, 1, 1, int(GOLD)
    while n and have < size:  # runs of 1, 2, 4 ... words are joined as the bits of `size` say; by and shift are powers of GOLD
        if size & step:
            out = part[: max(0, len(out) - step)] * np.uint64(by) + out[step:] if have else part
            have, by = have + step, by * shift % 2**64
        if have < size:
            part, step, shift = part[:-step] * np.uint64(shift) + part[step:], 2 * step, shift * shift % 2**64
    out = out[:n]
    return mix64(out ^ mix64(np.array([host], np.int64).view(np.uint64)))


class Stream:
    """A page's words: their hashes, its blocks' lengths, and hashes of blocks below `run` words as wholes (0 for others, which nobody asks for).

    Blocks have one blank between words and none at their ends, as blocks() gives them.
    """

    def __init__(self, blocks: list[str], host: int, run: int):
        self.host, self.sizes = host, np.array([t.count(" ") + 1 for t in blocks], np.int64)
        self.x = word_hashes(" ".join(blocks).encode("utf-8", "surrogatepass"))
        self.whole = np.zeros(len(blocks), np.uint64)
        short = np.flatnonzero(self.sizes < run)
        whole = [xxhash.xxh3_64_intdigest(blocks[i].encode("utf-8", "surrogatepass"), seed=1) for i in short]
        self.whole[short] = mix64(np.array(whole, np.uint64) ^ mix64(np.array([host + 1], np.int64).view(np.uint64)))

    def least_halves(self, run: int) -> np.ndarray:
        """Of each run, the smallest hash of the half-runs in it: equal runs have equal ones."""
        half = max(1, run // 2)
        h = window_hashes(self.x, half, self.host)
        n = len(self.x) - run + 1
        if n <= 0:
            return h[:0]
        wide, step = run - half + 1, 1
        while 2 * step <= wide:
            h, step = np.minimum(h[:-step], h[step:]), 2 * step
        return np.minimum(h[:n], h[wide - step :][:n])


def suffix_ranks(tokens: np.ndarray, depth: int) -> np.ndarray:
    """The rank of each suffix in the order by its first `depth` tokens, by prefix doubling; equal beginnings share a rank."""
    rank, size = np.unique(tokens, return_inverse=True)[1].astype(np.int64), 1
    while size < depth:
        step = min(size, depth - size)
        after = np.concatenate([rank[step:] + 1, np.zeros(min(step, len(rank)), np.int64)])
        rank = np.unique(rank * (len(rank) + 2) + after, return_inverse=True)[1].astype(np.int64)
        size += step
    return rank


def host_runs(streams: list[Stream], parts: np.ndarray, wanted: list[np.ndarray], run: int) -> tuple[np.ndarray, np.ndarray]:
    """(key, pages) of the runs of a host's pages that begin at wanted places; a page counts as its part."""
    bars = np.arange(len(streams), dtype=np.int64) - 2**62  # ends of pages are unlike each other and all words
    text = np.concatenate([np.concatenate([s.x.view(np.int64), bars[i : i + 1]]) for i, s in enumerate(streams)])
    begin = np.cumsum([0, *(len(s.x) + 1 for s in streams)])
    at = np.concatenate([begin[i] + w for i, w in enumerate(wanted)])
    page = np.repeat(np.arange(len(streams)), [len(w) for w in wanted])
    rank = suffix_ranks(text, run)[at]
    # one row of each (run, page); then the pages of a run stand side by side
    _, one = np.unique(rank * len(streams) + page, return_index=True)
    ranks, first = np.unique(rank[one], return_index=True)
    pages = np.add.reduceat(parts[page[one]], first) if len(first) else np.empty(0)
    spots = at[one][first]
    keys = window_hashes(text.view(np.uint64), run, streams[0].host)[spots]
    return keys.view(np.int64), pages


def covered(sizes: np.ndarray, runs: np.ndarray, run: int) -> np.ndarray:
    """Whether each block's tokens are all covered by the runs that begin at these places."""
    step = np.zeros(int(sizes.sum()) + 1, np.int64)
    step[runs] += 1
    step[runs + run] -= 1
    bare = np.concatenate([[0], (step[:-1].cumsum() == 0).cumsum()])
    ends = sizes.cumsum()
    return bare[ends] == bare[ends - sizes]


def kept(blocks: list[str], inside: list[bool], host: int, run: int, found: np.ndarray, wide: np.ndarray) -> list[str]:
    """Blocks of a page without those covered by repeats: by `found` ones outside articles, by `wide` ones inside (sorted keys)."""
    if not len(found) or not blocks:
        return list(blocks)
    s, inside = Stream(blocks, host, run), np.array(inside, bool)
    among = lambda k, of: of[np.minimum(np.searchsorted(of, k), len(of) - 1)] == k if len(of) else np.zeros(len(k), bool)
    keys, whole = window_hashes(s.x, run, host).view(np.int64), s.whole.view(np.int64)
    at, short = np.flatnonzero(among(keys, found)), np.flatnonzero(s.sizes < run)
    short = short[among(whole[short], found)]
    if not len(at) and not len(short):
        return list(blocks)

    def gone(runs, ends):
        out = covered(s.sizes, runs, run) & (s.sizes >= run)
        out[ends] = True
        return out

    # wide repeats are found ones too
    out, article = gone(at, short) & ~inside, gone(at[among(keys[at], wide)], short[among(whole[short], wide)]) & inside
    if 5 * int(s.sizes[article].sum()) <= 4 * int(s.sizes[inside].sum()):
        out |= article
    return [t for t, g in zip(blocks, out) if not g]


PAGE = "page_id long, url string, host long, page long, blocks array<string>, inside array<boolean>"


def parsed(pages: DataFrame) -> DataFrame:
    """The blocks of each page; host and page are numbers of the host and of the page's blocks."""

    def run(frames):
        for f in frames:
            got = [blocks(h if isinstance(h, str) else None) for h in f["html"]]
            number = lambda x: xxhash.xxh3_64_intdigest(x.encode("utf-8", "surrogatepass")) - 2**63
            host = [number(h) for h in f["host"]]
            page = [number(f"{h}\n" + "\n".join(f"{int(a)}{t}" for t, a in b)) for h, b in zip(host, got)]
            yield pd.DataFrame({"page_id": pd.array(plain_ids(f["page_id"]), "Int64"), "url": f["url"], "host": host, "page": page, "blocks": [[t for t, _ in b] for b in got], "inside": [[a for _, a in b] for b in got]})

    host = F.coalesce(F.lower(F.regexp_extract("url", r"^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]+)", 1)), F.lit(""))
    x = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    return map_frames(x.withColumn("host", host), run, PAGE)


def filter_bits(keys: DataFrame) -> np.ndarray:
    """A hash filter of fixed size (8 MB) over the keys, as bytes."""
    low = F.col("key").bitwiseAND(F.lit(FILTER_BITS - 1))
    rows = keys.select(F.shiftright(low, 15).cast("int").alias("piece"), low.bitwiseAND(F.lit(32767)).alias("bit")).groupBy("piece").agg(F.bitmap_construct_agg("bit").alias("bitmap")).collect()
    out = np.zeros(FILTER_BITS // 8, np.uint8)
    for r in rows:
        out[r["piece"] * 4096 : (r["piece"] + 1) * 4096] = np.frombuffer(r["bitmap"], np.uint8)
    return out


def passes(bits: np.ndarray, keys: np.ndarray) -> np.ndarray:
    low = (keys & np.uint64(FILTER_BITS - 1)).astype(np.int64)
    return bits[low >> 3] >> (low & 7).astype(np.uint8) & 1 == 1


def by_host(f: pd.DataFrame, run: int):
    """(host, streams, parts) of the pages of a frame, host by host."""
    for host, g in f.groupby("host", sort=False):
        yield int(host), [Stream(list(b), int(host), run) for b in g["blocks"]], g["part"].to_numpy(dtype=float)


COUNTS = "host long, key long, whole boolean, pages double"


def repeats(x: DataFrame, s: Scratch, run: int, distinct: int) -> DataFrame:
    """(key, wide) of the runs and short blocks on `distinct` distinct pages of a host; wide: on half of its pages too."""
    copies = s.settle(x.groupBy("page").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "copies")
    look = maybe_in(x.select(F.col("page").alias("key"), "host", "blocks"), copies.select(F.col("page").alias("key")))
    once = look.where("not maybe").select("host", "blocks", F.lit(1.0).alias("part"))
    more = look.where("maybe").join(copies, F.col("key") == F.col("page"), "left").select("host", "blocks", (1 / F.coalesce("n", F.lit(1))).alias("part"))
    rows = once.unionByName(more)

    def summed(host, key, whole, part):
        key, at = np.unique(key, return_inverse=True)
        return pd.DataFrame({"host": host, "key": key.view(np.int64), "whole": whole, "pages": np.bincount(at, part, len(key))})

    def halves(frames):
        for f in frames:
            for host, streams, parts in by_host(f, run):
                for whole, keys in ((False, [np.unique(t.least_halves(run)) for t in streams]), (True, [np.unique(t.whole[t.sizes < run]) for t in streams])):
                    yield summed(host, np.concatenate(keys), whole, np.repeat(parts, [len(k) for k in keys]))

    def enough(counts):
        return counts.groupBy("host", "key", "whole").agg(F.sum("pages").alias("pages")).where(F.col("pages") > distinct - 0.001)

    half = s.settle(enough(map_frames(rows, halves, COUNTS)), "halves")
    bits = x.sparkSession.sparkContext.broadcast(filter_bits(half.where("not whole")))

    def runs(frames):
        for f in frames:
            for host, streams, parts in by_host(f, run):
                wanted = [np.flatnonzero(passes(bits.value, t.least_halves(run))) for t in streams]
                if sum(map(len, wanted)):
                    key, pages = host_runs(streams, parts, wanted, run)
                    yield pd.DataFrame({"host": host, "key": key, "whole": False, "pages": pages})

    common = enough(map_frames(rows, runs, COUNTS)).unionByName(half.where("whole"))
    hosts = x.groupBy("host", "page").agg(F.first("host").alias("h")).groupBy("host").agg(F.count(F.lit(1)).alias("all"))
    return s.settle(common.join(hosts, "host").select("key", (2 * F.col("pages") > F.col("all") - 0.001).alias("wide")).distinct(), "common")


def extract(pages: DataFrame, run: int = 16, distinct: int = 3, most_keys: int = 1_000_000) -> DataFrame:
    """page_id, url, text, n_chars of every page. Up to `most_keys` repeats are broadcast (9 MB); more are sent to their pages by joins."""
    spark = pages.sparkSession
    x = Scratch(spark).settle(parsed(pages), "pages")
    with scratch(spark) as s:
        common = repeats(x, s, run, distinct)
        few = common.count() <= most_keys
        if few:
            got = common.toArrow()
            keys = [np.sort(np.array(got.filter(m).column("key") if m is not None else got.column("key"), np.int64)) for m in (None, got.column("wide"))]
            keys = spark.sparkContext.broadcast(keys)
            done = x.select("page_id", "url", "host", "blocks", "inside")
        else:
            own = map_frames(x.select("page", "host", "blocks"), lambda frames: page_keys(frames, run), "page long, key long").distinct()
            found = own.join(common, "key").groupBy("page").agg(F.collect_list(F.when(~F.col("wide"), F.col("key"))).alias("near"), F.collect_list(F.when(F.col("wide"), F.col("key"))).alias("wide"))
            done = x.join(Scratch(spark).settle(found, "found"), "page", "left").select("page_id", "url", "host", "blocks", "inside", "near", "wide")

    def clean(frames):
        for f in frames:
            if few:
                each = [keys.value] * len(f)
            else:
                arrays = [[np.array([] if c is None else c, np.int64) for c in r] for r in zip(f["near"], f["wide"])]
                each = [(np.sort(np.concatenate(r)), np.sort(r[1])) for r in arrays]
            text = ["\n".join(kept(list(b), list(i), int(h), run, *k)) for b, i, h, k in zip(f["blocks"], f["inside"], f["host"], each)]
            yield pd.DataFrame({"page_id": pd.array(plain_ids(f["page_id"]), "Int64"), "url": f["url"], "text": text})

    out = map_frames(done, clean, "page_id long, url string, text string")
    return out.select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"))


def page_keys(frames, run: int):
    """(page, key) of the runs and short blocks of each page."""
    for f in frames:
        streams = [Stream(list(b), int(h), run) for b, h in zip(f["blocks"], f["host"])]
        keys = [np.unique(np.concatenate([window_hashes(t.x, run, t.host), t.whole[t.sizes < run]])).view(np.int64) for t in streams]
        yield pd.DataFrame({"page": np.repeat(f["page"].to_numpy(dtype=np.int64), [len(k) for k in keys]), "key": np.concatenate(keys) if keys else np.empty(0, np.int64)})
