"""Main text of web pages by a suffix array of their host, with page structure as a guard.

The blocks of every page that are not markup's menus, headers, footers and the like become a token stream. The streams
of a host are concatenated and their suffixes sorted (`hostarray`); neighbours from distinct pages tell for every token how
far another page repeats it, and on how many pages. Runs of DEPTH or more tokens that distinct pages share are boilerplate
and go; unique runs stay. Structure guards this: where a page has an <article> (or <main>, or an element of that role), only
its blocks are text, and inside it a shared run goes only if it stands on most pages of the host, since two pages may well
carry one article or quote one passage; an article that would lose everything stays.

A host beyond PART_BYTES is dealt by page into several arrays. What its pages share is then found as windows of DEPTH tokens
over all its pages, so the text is that of one array: a run of DEPTH tokens or more is covered exactly by its windows.
"""

from __future__ import annotations

import html as _html
import re
from itertools import chain

import numpy as np
import pandas as pd
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wideappeal.llm.common import WordHash, hashed, mix, parts, small, stash, trim
from wideappeal.llm.hostarray import PageArray, covered
from wideappeal.llm.urls import split_url
from wideappeal.session import ship

#: Tokens from which a common run counts as long; html bytes of a host whose pages stand in one array; hosts of a broadcast.
DEPTH, PART_BYTES, MOST_HOSTS = 10, 4_000_000, 200_000
#: An article's run is boilerplate only if it stands on more than this share of an array's pages, of which there are so many.
TEMPLATE_SHARE, TEMPLATE_PAGES = 0.5, 8
#: Buckets of window fingerprints in which pages of a large host are counted first.
BUCKETS = 1 << 14
#: Fixed element and attribute names, by role.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style title textarea xmp noembed noframes".split())
NEVER = frozenset("head nav footer aside form noscript template svg math iframe button select dialog menu object audio video canvas datalist".split()) | RAW
BLOCK = frozenset("address article aside blockquote body br caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul".split())
CLOSES_P = BLOCK - {"br", "option", "legend", "caption", "td", "th", "tr", "tbody", "thead", "tfoot", "body", "html"}
ROLES = frozenset("navigation banner contentinfo complementary search dialog alert alertdialog menu menubar toolbar".split())
NAMES = re.compile(
    r"(?:^|[^a-z])(?:ad|ads|adv|advert\w*|adbox|banner|sponsor\w*|promo\w*|nav\w*|menu\w*|breadcrumb\w*|sidebar\w*|side-bar|footer\w*|masthead|site-header|page-header|"
    r"cookie\w*|consent\w*|gdpr|notice\w*|notification\w*|alert\w*|popup\w*|modal\w*|overlay|newsletter\w*|subscribe\w*|signup|comment\w*|disqus\w*|respond|replies|related\w*|share|sharing|social\w*|widget\w*|skip-link|toolbar)(?:$|[^a-z])")
_TAG = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z)", re.S)
_ATTR = re.compile(r"(class|id|role|style|hidden|aria-hidden)\b(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?", re.I)


def _kind(name: str, attributes: str) -> str:
    """'out', 'article', 'main' or ''."""
    if name in NEVER:
        return "out"
    kind = name if name in ("article", "main") else ""
    if attributes:
        for key, a, b, c in _ATTR.findall(attributes):
            key, value = key.lower(), (a or b or c).lower()
            if key == "hidden" or key == "aria-hidden" and value == "true" or key == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value):
                return "out"
            if key == "role":
                if value in ROLES:
                    return "out"
                kind = kind or {"main": "main", "article": "article"}.get(value, "")
            if key in ("class", "id") and name not in ("body", "html", "main") and NAMES.search(value):
                return "out"
    return kind


def blocks(page: str | None) -> dict[str, list[str]]:
    """Raw texts of blocks in page order, by where they stand: 'article', 'main' or 'open'. Headers count in articles only."""
    found: dict[str, list[str]] = {"article": [], "main": [], "open": []}
    if not page:
        return found
    stack: list[tuple[str, str]] = []
    part: list[str] = []
    where = ["open"]  # of the current position; 'out' wins over everything
    at, n = 0, len(page)

    def flush():
        if part:
            text = "".join(part)
            part.clear()
            if where[0] != "out" and text.strip():
                found[where[0]].append(text)

    def settle():
        kinds = {k for _, k in stack}
        inside = "article" if "article" in kinds else "main" if "main" in kinds else "open"
        out = "out" in kinds or "header" in kinds and inside == "open"
        now = "out" if out else inside
        if now != where[0]:
            flush()
            where[0] = now

    while at < n:
        m = _TAG.search(page, at)
        if not m:
            part.append(page[at:])
            break
        if m.start() > at:
            part.append(page[at : m.start()])
        at = m.end()
        name = (m.group(2) or m.group(5) or "").lower()
        if not name:
            continue
        if name in BLOCK:
            flush()
        if m.group(1) or m.group(4):
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] == name:
                    del stack[i:]
                    settle()
                    break
            continue
        attributes = m.group(3) or m.group(6) or ""
        if name in RAW:
            end = re.compile(rf"</{re.escape(name)}\b[^>]*(?:>|\Z)", re.I).search(page, at)
            at = end.end() if end else n
            continue
        if name in VOID:
            continue
        if name in CLOSES_P:
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] == "p":
                    del stack[i:]
                    break
                if stack[i][0] in BLOCK:
                    break
        if name in ("li", "dt", "dd", "tr", "td", "th", "option") and stack and stack[-1][0] == name:
            stack.pop()
        kind = _kind(name, attributes)
        if kind in ("article", "main") and not any(k in ("article", "main") for _, k in stack):
            # a menu that was never closed ends where the article begins
            while stack and stack[-1][1] in ("out", "header"):
                stack.pop()
        if attributes.rstrip().endswith("/") and name not in BLOCK:
            continue
        stack.append((name, "header" if name == "header" and not kind else kind))
        settle()
    flush()
    return found


def clean(raw: list[str]) -> list[str]:
    """Decoded, white space collapsed, empty blocks gone."""
    return [t for t in (" ".join(_html.unescape(x).split()) for x in raw) if t]


def marked(page: str | None) -> tuple[bool, list[str]]:
    """(whether an article or main element guards the text, its blocks in page order)."""
    found = blocks(page)
    for kind in ("article", "main"):
        if text := clean(found[kind]):
            return True, text
    return False, clean(found["open"])


def parse(page: str | None) -> tuple[str | None, list[str] | None]:
    """What structure alone says: (text of the article or main element, None), else (None, open blocks), or ("", None)."""
    guarded, texts = marked(page)
    return (" ".join(texts), None) if guarded or not texts else (None, texts)


def _windows(tokens: list[str], cache: WordHash, depth: int) -> np.ndarray:
    """Fingerprint of the first depth tokens of every suffix that has as many."""
    if len(tokens) < depth:
        return np.empty(0, np.uint64)
    h = hashed(cache, [t.encode("utf-8", "surrogatepass") for t in tokens])
    out = np.zeros(len(h) - depth + 1, np.uint64)
    for j in range(depth):
        out = (out + h[j : len(h) - depth + 1 + j]) * np.uint64(0x9E3779B97F4A7C15)
        out ^= out >> np.uint64(31)
    return mix(out)


def main_texts(texts: list[list[str]], guarded: list[bool], pages: np.ndarray, depth: int = DEPTH, elsewhere: dict[int, np.ndarray] | None = None) -> list[str]:
    """Main text of each page of one array from its blocks' tokens. elsewhere: the windows to take out of each page, if its host
    has several arrays; the array alone then says too little."""
    number: dict[str, int] = {}
    streams = [np.array([number.setdefault(w, len(number)) for w in t], np.int64) for t in texts]
    if elsewhere is None:
        array = PageArray(streams, pages)
        long, sharing = array.longest(), array.sharing(depth)
        del array.ranks
    else:
        long = sharing = np.zeros(sum(len(t) + 1 for t in texts), np.int64)
    n_pages = len(np.unique(pages))
    out, at = [], 0
    cache = WordHash()
    for i, tokens in enumerate(texts):
        n = len(tokens)
        l, s = long[at : at + n], sharing[at : at + n]
        at += n + 1
        if elsewhere is not None:
            starts = np.flatnonzero(np.isin(_windows(tokens, cache, depth).view(np.int64), elsewhere.get(i, [])))
            gone = covered(starts, np.full(len(starts), depth), n)
        elif guarded[i]:
            starts = np.flatnonzero((l >= depth) & (s > TEMPLATE_SHARE * n_pages)) if n_pages >= TEMPLATE_PAGES else np.empty(0, np.int64)
            gone = covered(starts, np.full(len(starts), depth), n)
        else:
            starts = np.flatnonzero(l >= depth)
            gone = covered(starts, l[starts], n)
        if guarded[i] and gone.all():
            gone[:] = False
        out.append(" ".join(w for w, g in zip(tokens, gone.tolist()) if not g) if gone.any() else " ".join(tokens))
    return out


def _hot(many: DataFrame, depth: int) -> DataFrame:
    """(host, hot): buckets of window fingerprints that more rows than TEMPLATE_SHARE of the host's distinct pages have. A
    window on so many pages lies in one of them, so only few windows need be counted; tasks send one array a host."""

    def count(batches):
        cache, z, seen = WordHash(), zstandard.ZstdDecompressor(), {}
        for t in batches:
            for h, page_id, body in zip(t["host"], t["page_id"], t["body"]):
                one = seen.setdefault(h, np.zeros(BUCKETS, np.int64))
                one[np.unique((_windows(_tokens(z.decompress(body)), cache, depth) % np.uint64(BUCKETS)).astype(np.int64))] += 1
        c = zstandard.ZstdCompressor(level=3)
        for h, one in seen.items():
            yield pd.DataFrame({"host": [h], "counts": [c.compress(one.tobytes())]})

    def total(pdf):
        z = zstandard.ZstdDecompressor()
        got = sum(np.frombuffer(z.decompress(x), np.int64) for x in pdf["counts"])
        return pd.DataFrame({"host": pdf["host"].iloc[:1], "hot": [np.flatnonzero(got > TEMPLATE_SHARE * pdf["size"].iloc[0])]})

    size = many.groupBy("host").agg(F.count_distinct("page_id").alias("size")).select(F.col("host").alias("large"), "size")
    counts = many.select("host", "page_id", "body").mapInPandas(count, "host string, counts binary")
    return counts.join(small(size, MOST_HOSTS), F.col("host") == F.col("large")).select("host", "counts", "size").groupBy("host").applyInPandas(total, "host string, hot array<long>")


def searched(hosts: DataFrame) -> DataFrame:
    """Large hosts (open, hot, ...) whose windows are looked for: no window of a host without open pages and without hot buckets
    goes, so its pages are not read again."""
    return hosts.filter(F.col("open") | (F.coalesce(F.array_size("hot"), F.lit(0)) > 0))


PARSED = "page_id long, url string, host string, part long, parts long, guarded boolean, body binary"


def extract(pages: DataFrame, depth: int = DEPTH, part_bytes: int = PART_BYTES) -> DataFrame:
    """page_id, url, text, n_chars for every row of pages (page_id, url, html).

    Null or empty html has empty text. Rows of one page_id don't count as distinct pages; null page_ids are one page.
    Null urls share one host. Extra columns are ignored, whatever they are called; an empty table gives no rows.
    """
    spark = ship(pages.sparkSession)
    host, _ = split_url(F.col("url"))
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), host.alias("host"), F.col("html").cast("string").alias("html"))
    size = F.ceil(F.sum(F.coalesce(F.octet_length("html"), F.lit(0)) + 100) / part_bytes).cast("long")
    large = rows.groupBy("host").agg(size.alias("parts")).filter("parts > 1").select(F.col("host").alias("large"), "parts")
    placed = rows.join(small(large, MOST_HOSTS), F.col("host") == F.col("large"), "left").withColumn("parts", F.coalesce("parts", F.lit(1).cast("long")))
    placed = placed.select("page_id", "url", "host", F.pmod(F.xxhash64("page_id"), F.col("parts")).alias("part"), "parts", "html")

    def read(batches):
        z = zstandard.ZstdCompressor(level=3)
        for t in batches:
            got = [marked(x) for x in t["html"]]
            body = [z.compress("\n".join(b).encode("utf-8", "surrogatepass")) for _, b in got]
            yield t[["page_id", "url", "host", "part", "parts"]].assign(guarded=[g for g, _ in got], body=body)

    parsed = stash(placed.mapInPandas(read, PARSED), "parsed")
    page = F.coalesce("page_id", F.lit(-1).cast("long"))
    many = parsed.filter("parts > 1").select(page.alias("page_id"), "host", "part", "guarded", "body")
    sides = parsed.select("host", "part", F.when(F.col("parts") > 1, 2).otherwise(1).alias("kind"), "page_id", "url", "guarded", "body", F.lit(None).cast("array<long>").alias("keys"))
    if not many.isEmpty():

        size = many.groupBy("host").agg(F.count_distinct("page_id").alias("size"), F.bool_or(~F.col("guarded")).alias("open")).withColumnRenamed("host", "large")
        size = size.withColumn("size", F.when(F.col("size") >= TEMPLATE_PAGES, F.col("size"))).join(_hot(many, depth).withColumnRenamed("host", "large"), "large", "left")
        dealt = many.join(small(searched(stash(size, "hosts")), MOST_HOSTS), F.col("host") == F.col("large"))

        def suffixes(batches):  # all windows where open pages may share them, else those that can stand on most pages
            cache, z = WordHash(), zstandard.ZstdDecompressor()
            for t in batches:
                for r in t.itertuples(index=False):
                    k = np.unique(_windows(_tokens(z.decompress(r.body)), cache, depth))
                    if not r.open:
                        hot = np.zeros(BUCKETS, bool)
                        hot[[] if r.hot is None else np.asarray(r.hot, np.int64)] = True
                        k = k[hot[(k % np.uint64(BUCKETS)).astype(np.int64)]]
                    if len(k):
                        yield pd.DataFrame({"host": r.host, "key": k.view(np.int64), "page_id": r.page_id, "part": r.part, "guarded": r.guarded, "size": pd.array([r.size if pd.notna(r.size) else None] * len(k), "Int64")})

        order = dealt.select("host", "page_id", "part", "guarded", "body", "size", "open", "hot").mapInPandas(suffixes, "host string, key long, page_id long, part long, guarded boolean, size long")
        common = order.select("host", "key", "page_id", "size").distinct().groupBy("host", "key", "size").agg(F.count(F.lit(1)).alias("n")).filter("n > 1")
        common = common.select("host", "key", F.coalesce(F.col("n") > TEMPLATE_SHARE * F.col("size"), F.lit(False)).alias("on_most"))
        keys = order.drop("size").join(common, ["host", "key"]).filter("on_most OR NOT guarded").groupBy("host", "part", "page_id", "guarded").agg(F.collect_set("key").alias("keys"))
        sides = sides.unionByName(keys.select("host", "part", F.lit(0).alias("kind"), "page_id", F.lit(None).cast("string").alias("url"), "guarded", F.lit(None).cast("binary").alias("body"), "keys"))

    def settle(batches):  # rows come sorted by array: whole arrays at a time, the last one of a batch waits for the next
        held: list = []
        now = None
        z = zstandard.ZstdDecompressor()

        def finish():
            mine = [r for r in held if r.kind > 0]
            ids = pd.array([r.page_id for r in mine], dtype="Int64")
            plain = [-1 if pd.isna(x) else int(x) for x in ids]
            guarded = [bool(r.guarded) for r in mine]
            keys = {(int(r.page_id), bool(r.guarded)): np.asarray(r.keys, np.int64) for r in held if r.kind == 0}
            elsewhere = {i: keys[x] for i, x in enumerate(zip(plain, guarded)) if x in keys} if mine[0].kind == 2 else None
            texts = main_texts([_tokens(z.decompress(r.body)) for r in mine], guarded, np.array(plain, np.int64), depth, elsewhere)
            trim()
            return pd.DataFrame({"page_id": ids, "url": [r.url for r in mine], "text": texts})

        for t in chain(batches, [None]):
            for r in [None] if t is None else t.itertuples(index=False):
                here = None if r is None else (r.host, r.part)
                if here != now and held:
                    yield finish()
                    held = []
                now = here
                if r is not None:
                    held.append(r)

    dealt = sides.repartition(max(parts(spark), spark.sparkContext.defaultParallelism), "host", "part").sortWithinPartitions("host", "part", "kind")
    out = dealt.mapInPandas(settle, "page_id long, url string, text string")
    return out.withColumn("n_chars", F.length("text").cast("long"))


def _tokens(body: bytes) -> list[str]:
    return body.decode("utf-8", "surrogatepass").replace("\n", " ").split(" ") if body else []
