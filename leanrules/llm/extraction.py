"""Main text of web pages.

A page is read into blocks (runs of text between block-level tags), each with a role: `body` inside the page's article, `aside`
inside menus, headers, footers, sidebars, notices, adverts, forms and comments, `open` elsewhere. The tokens of all its blocks, the article's included, are the page's stream, and all suffixes of a host's streams are
put in order. Suffixes that agree on their first `span` tokens stand together there; where such a run comes from
`least` pages and a `share` of the host's pages, its tokens are covered. A block that is wholly in covered runs of LONG tokens or more is boilerplate and goes, inside an article and outside. Of what is left a page with an article gives the
article's blocks, any other page its open blocks; if a page's article is covered to the last block, the page is one of many copies and keeps it.

The order is only needed as far as `span` tokens, so suffixes are grouped by host and leading tokens. A host's pages are dealt to parts by sketches (the least hash of their text outside menus and the like), a host with a third of all pages to
many; copies and near copies have one sketch but for chance, so they count as one page and do not make their text boilerplate. Only runs that are frequent in some part are counted over the whole host, which loses none.

Roles come from elements and ARIA roles; class and id names count outside an article only, but for names of adverts, sharing, comments and the like on containers, never on paragraphs, headings or list items. An inline element that is no text of the page is
left out without parting the paragraph around it.

Defined results: a null or empty html gives the empty text; null urls share one host; a very long page is read whole, elements nested to any depth; pages with one text (ties, repeated rows) each get it; markup without text gives the empty text; an empty table gives no rows; further columns are not read.
"""

from __future__ import annotations

import html
import re
from collections import Counter
from collections.abc import Iterator, Sequence
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored, sub_batches
from .jaccard import mixed

#: Tokens of the shortest covered run for which a block is left out.
LONG = 10
#: Bytes whose running sums are made at a time, unless a token is longer.
SLICE = 1 << 18
#: A number for each byte.
BYTES = mixed(np.arange(1, 257, dtype=np.uint64))

# Element names of HTML by what they do here.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template iframe xmp noembed noframes svg object canvas audio video select".split())
BLOCK = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre search section summary table tbody td tfoot th thead tr ul".split())
CHROME_TAGS = frozenset("nav footer aside form menu dialog button head search fieldset label".split())
CHROME_ROLES = frozenset("navigation banner contentinfo complementary search dialog alert alertdialog menu menubar form toolbar".split())
CHROME_WORDS = frozenset(
    "ad ads adsense advert adverts advertisement advertising advertorial sponsor sponsored sponsors promo promos promotion banner banners cookie cookies consent gdpr notice notices notification notifications alert newsletter subscribe subscription signup login "
    "sidebar sidebars menu menus nav navbar navigation breadcrumb breadcrumbs footer masthead topbar toolbar comment comments disqus respond replies reply reader share sharing social related recommended recommendations popup modal overlay widget widgets pagination pager skip toc form search hidden noprint".split()
)
#: The words of these that make a container chrome inside an article too.
INNER_WORDS = frozenset("ad ads adsense advert adverts advertisement advertising sponsored sponsors promo cookie cookies consent gdpr newsletter subscribe disqus comment comments respond replies share sharing social related recommended recommendations".split())
TEXT_TAGS = frozenset("p h1 h2 h3 h4 h5 h6 li dd dt td th pre blockquote figcaption".split())
#: Class names in which such a word does not make an element chrome.
CONTENT_WORDS = frozenset("article articlebody post entry story content main body text".split())
CLOSES_P = BLOCK - {"html", "body"}

TAG = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([A-Za-z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|\Z)", re.S)
ATTRIBUTE = re.compile(r"""([^\s=/>"']+)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+)))?""")
NAME_WORDS = re.compile(r"[a-z]+|[A-Z][a-z]*|[A-Z]+(?![a-z])")


#: What the attributes that make an element chrome have in their names.
TELLING = re.compile(r"hidden|style|role|class|id", re.I)
#: Characters of the longest attributes whose test is kept for the next element that has the same.
KEPT = 300


@lru_cache(maxsize=10_000)
def _attributed_chrome(tag: str, attributes: str, in_article: bool) -> bool:
    for name, *values in ATTRIBUTE.findall(attributes):
        name, value = name.lower(), values[0] or values[1] or values[2]
        if name == "hidden" or name == "aria-hidden" and value == "true" or name == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value):
            return True
        if name == "role" and value.lower() in CHROME_ROLES:
            return True
        if name in ("class", "id"):
            for one in value.split():
                words = {w.lower() for w in NAME_WORDS.findall(one)}
                if words & (INNER_WORDS if in_article else CHROME_WORDS) and not (in_article and tag in TEXT_TAGS) and not (words & CONTENT_WORDS and not words & {"comment", "comments", "ad", "ads", "related", "share", "sidebar", "footer", "nav", "notice", "newsletter"}):
                    return True
                if "header" in words and not in_article and words & {"site", "page", "top", "global", "main"}:
                    return True
    return False


def _chrome(tag: str, attributes: str, in_article: bool) -> bool:
    if tag in CHROME_TAGS or tag == "header" and not in_article:
        return True
    if not attributes or tag in ("html", "body", "article", "main") and "role" not in attributes and "comment" not in attributes:
        return False
    if not TELLING.search(attributes):
        return False
    return (_attributed_chrome if len(attributes) <= KEPT else _attributed_chrome.__wrapped__)(tag, attributes, in_article)


def _container(tag: str, attributes: str) -> int:
    """How surely an element holds the article: 3 for article, 2 for main, 1 by its name, 0 not."""
    if tag == "article":
        return 3
    if tag == "main":
        return 2
    if attributes and tag in ("div", "section", "td"):
        return (_named_container if len(attributes) <= KEPT else _named_container.__wrapped__)(attributes)
    return 0


@lru_cache(maxsize=10_000)
def _named_container(attributes: str) -> int:
    for name, *values in ATTRIBUTE.findall(attributes):
        name, value = name.lower(), (values[0] or values[1] or values[2]).lower()
        if name == "role" and value in ("main", "article"):
            return 3 if value == "article" else 2
        if name == "itemprop" and value == "articlebody":
            return 3
        if name in ("class", "id") and re.search(r"(?:^|[\s_-])(?:article|post|entry|story)(?:[_-]?(?:body|content|text))?(?:$|\s)|(?:^|\s)(?:main[_-]?)?content(?:$|\s)", value):
            return 1
    return 0


def page_blocks(page: str) -> list[tuple[str, int, int, bool]]:
    """(text, container, which container, chrome) of each block in page order; references are decoded and white space is single."""
    out: list[tuple[str, int, int, bool]] = []
    parts: list[str] = []
    stack: list[tuple[str, bool | None, int, int]] = []  # open elements: name, chrome (None: left out inline), container, which
    chrome, level, which, made = False, 0, 0, 0
    opened: Counter[str] = Counter()
    skipped = 0  # open inline elements whose text is left out

    def flush() -> None:
        if parts:
            text = " ".join(html.unescape("".join(parts)).split())
            parts.clear()
            if text:
                out.append((text, level, which, chrome))

    def pop_to(k: int) -> None:
        nonlocal chrome, level, which
        nonlocal skipped
        flush()
        cut(k)
        chrome, level, which = next(((c, l, w) for _, c, l, w in reversed(stack) if c is not None), (False, 0, 0))

    def cut(k: int) -> None:
        nonlocal skipped
        for element in stack[k:]:
            opened[element[0]] -= 1
            skipped -= element[1] is None
        del stack[k:]

    at, n = 0, len(page)
    find = TAG.search
    while at < n:
        m = find(page, at)
        if not m:
            parts.append("" if skipped else page[at:])
            break
        if m.start() > at and not skipped:
            parts.append(page[at : m.start()])
        at = m.end()
        tag = m[2]
        if tag is None:
            continue
        tag = tag.lower()
        if m[1]:
            if tag == "br":
                parts.append(" ")
            for k in range(len(stack) - 1, -1, -1) if opened[tag] else ():
                if stack[k][0] == tag:
                    if tag in BLOCK:
                        pop_to(k)
                    else:
                        opened[tag] -= 1
                        skipped -= stack[k][1] is None
                        del stack[k]
                    break
                if stack[k][0] in ("article", "main", "body") and tag not in ("article", "main", "body", "html"):
                    break  # a stray end tag does not end the article
            continue
        attributes = m[3]
        if tag in VOID:
            if tag == "hr":
                flush()
            elif tag in ("br", "wbr") and tag == "br":
                parts.append(" ")
            continue
        if tag in RAW:
            if not attributes.rstrip().endswith("/"):
                end = re.compile(rf"</{tag}\s*(?:>|\Z)", re.I).search(page, at)
                at = end.end() if end else n
            if tag in ("title",):
                flush()
            continue
        block = tag in BLOCK
        if block:
            flush()
            if tag in CLOSES_P and stack:
                for k in range(len(stack) - 1, -1, -1):
                    if stack[k][0] == "p" or stack[k][0] == tag == "li" or stack[k][0] == tag and tag in ("dt", "dd", "tr", "td", "th"):
                        pop_to(k)
                        break
                    if stack[k][0] in BLOCK:
                        break
        is_chrome = chrome or _chrome(tag, attributes, level > 1)
        if not block:
            aside = is_chrome and not chrome
            if aside or tag not in ("b", "i", "a", "em", "strong", "font", "u", "small", "code"):
                stack.append((tag, None if aside else chrome, level, which))
                opened[tag] += 1
                skipped += aside
            continue
        flush()
        kind = 0 if is_chrome else _container(tag, attributes)
        if kind > level:
            made += 1
            level, which = kind, made
        chrome = is_chrome
        stack.append((tag, chrome, level, which))
        opened[tag] += 1
    flush()
    return out


def in_article(blocks: list[tuple[str, int, int, bool]]) -> list[bool]:
    """Of each block whether it is the article's; none is if the page has no article."""
    sizes: dict[int, int] = {}
    best = max((level for _, level, _, chrome in blocks if level and not chrome), default=0)
    for text, level, which, chrome in blocks:
        if level == best and best and not chrome:
            sizes[which] = sizes.get(which, 0) + len(text)
    most = max(sizes.values(), default=0)
    # of several articles, teasers are left out
    keep = {w for w, s in sizes.items() if s >= most / 3}
    return [bool(best) and level == best and which in keep and not chrome for _, level, which, chrome in blocks]


@lru_cache(maxsize=4)
def _powers(bits: int) -> tuple[np.ndarray, np.ndarray]:
    """The first 2 ** bits powers of an odd number and of its inverse, modulo 2 ** 64."""
    odd = 0x9E3779B97F4A7C15
    return tuple(np.multiply.accumulate(np.r_[np.uint64(1), np.full((1 << bits) - 1, x, np.uint64)]) for x in (odd, pow(odd, -1, 1 << 64)))


def _hashes(stream: str) -> np.ndarray:
    """A hash of each token of a stream with single spaces, from running sums over its bytes, a slice of tokens at a time."""
    if not stream:
        return np.empty(0, np.uint64)
    raw = np.frombuffer(stream.encode("utf-8", "replace"), np.uint8)
    gaps = np.flatnonzero(raw == 32)
    starts, ends = np.r_[0, gaps + 1], np.r_[gaps, len(raw)]
    out = np.empty(len(starts), np.uint64)
    k = 0
    while k < len(starts):
        a = starts[k]
        z = max(k + 1, int(np.searchsorted(ends, a + SLICE, "right")))
        piece = BYTES[raw[a : ends[z - 1]]]
        up, down = _powers(max(12, len(piece).bit_length()))
        sums = np.r_[np.uint64(0), np.cumsum(piece * up[: len(piece)], dtype=np.uint64)]
        out[k:z] = (sums[ends[k:z] - a] - sums[starts[k:z] - a]) * down[starts[k:z] - a]
        k = z
    return mixed(out)


def _windows(h: np.ndarray, span: int, salt: int = 0) -> np.ndarray:
    """A hash of the `span` tokens from each place of a stream of hashed tokens on, mixed with a salt; none in a stream of fewer tokens."""
    n = max(0, len(h) - span + 1)
    out = h[:n].copy()
    for k in range(1, span):
        out = out * np.uint64(0x9E3779B97F4A7C15) + h[k : n + k]
    return mixed(mixed(out) ^ np.uint64(salt & 0xFFFFFFFFFFFFFFFF)).view(np.int64)


def _stream(blocks: list[tuple[str, int, int, bool]]) -> str:
    return " ".join(text for text, *_ in blocks if text)


def _sketch(blocks: list[tuple[str, int, int, bool]], same: int, span: int) -> int:
    """The least hash of what is outside menus and the like; `same` stands for a text that is too short."""
    own = _windows(_hashes(" ".join(text for text, _, _, chrome in blocks if text and not chrome)), span)
    return int(own.min()) if len(own) else same


def settled(blocks: list[tuple[str, int, int, bool]], covered: Sequence[int] | None, span: int) -> tuple[str, int]:
    """(main text, covered tokens). covered: places of the stream from which span tokens are found on enough pages."""
    sizes = [text.count(" ") + 1 if text else 0 for text, *_ in blocks]
    mark = np.zeros(sum(sizes) + span, bool)
    for at in () if covered is None else covered:
        mark[at : at + span] = True
    hits = int(mark.sum())
    # what short runs cover is no boilerplate
    edges = np.flatnonzero(np.diff(np.r_[False, mark, False]))
    for a, z in zip(edges[::2], edges[1::2], strict=True):
        if z - a < LONG:
            mark[a:z] = False
    ends = np.cumsum([0, *sizes])
    fresh = [not (z > a and mark[a:z].all()) for a, z in zip(ends, ends[1:], strict=False)]
    body = in_article(blocks)
    if any(body):
        kept = [text for (text, *_), own, new in zip(blocks, body, fresh, strict=True) if own and new]
        return "\n\n".join(kept or [text for (text, *_), own in zip(blocks, body, strict=True) if own]), hits
    return "\n\n".join(text for (text, _, _, chrome), new in zip(blocks, fresh, strict=True) if new and not chrome), hits


def _host_runs(batches: Iterator[pa.RecordBatch], span: int, least: int, share: float) -> Iterator[pa.RecordBatch]:
    """Of rows (host, part, parts, sketch, text) in order: runs that are on a share of a part's sketches, and each part's number of sketches."""
    schema = pa.schema([("host", pa.int64()), ("parts", pa.int64()), ("total", pa.bool_()), ("lead", pa.int64()), ("n", pa.int64())])
    key: tuple[int, int, int] | None = None
    sketch, groups, group, waiting = None, [], [], 0

    def closed() -> None:
        nonlocal group, waiting
        if group:
            groups.append(np.unique(np.concatenate(group)))
        group, waiting = [], 0

    def flush() -> pa.RecordBatch:
        closed()
        lead, n = np.unique(np.concatenate(groups), return_counts=True)
        enough = n >= max(share * len(groups), least if key[2] == 1 else 1)
        lead, n, size = np.r_[0, lead[enough]], np.r_[len(groups), n[enough]], 1 + int(enough.sum())
        groups.clear()
        return pa.RecordBatch.from_arrays([pa.array(np.full(size, key[0])), pa.array(np.full(size, key[2])), pa.array(np.arange(size) == 0), pa.array(lead), pa.array(n)], schema=schema)

    for batch in sub_batches(batches, 256):
        for h, part, parts, s, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if (h, part, parts) != key:
                if key:
                    yield flush()
                key, sketch = (h, part, parts), None
            if s != sketch:
                closed()
                sketch = s
            w = _windows(_hashes(text), span, h)
            group.append(w)
            waiting += len(w)
            if waiting > 1_000_000:
                group = [np.unique(np.concatenate(group))]
                waiting = 0
    if key:
        yield flush()


def repeated_runs(rows: DataFrame, span: int, broadcast_rows: int, least: int, share: float, part_chars: int) -> DataFrame:
    """(lead) of all runs on `least` pages and a `share` of their host's pages, near copies counted once; rows: html, host, same.

    A host's pages are dealt to parts of some part_chars characters by their sketches. A run on a share of a host's sketches is on that share of some part's, so a part
    proposes only those, and what parts of a host with several propose is then counted over all its pages.
    """

    def streamed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[tuple[int, int, int]] = set()  # equal streams add nothing
        for batch in sub_batches(batches, 256):
            out = []
            for page, host, same in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                blocks = page_blocks(page)
                text, sketch = _stream(blocks), _sketch(blocks, same, span)
                mark = (host, sketch, xxhash.xxh3_64_intdigest(text.encode("utf-8", "replace")))
                if mark not in seen:
                    seen.add(mark)
                    out.append((host, sketch, text.encode("utf-8", "replace").decode()))
            yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], t) for k, t in enumerate((pa.int64(), pa.int64(), pa.string()))], names=["host", "sketch", "stream"])

    def small(df: DataFrame) -> DataFrame:
        return F.broadcast(df) if df.count() <= broadcast_rows else df

    sizes = rows.groupBy("host").agg(F.ceil(F.sum(F.length("html")) / part_chars).alias("parts")).where("parts > 1")
    parts = F.coalesce("parts", F.lit(1)).cast("bigint")
    streams = rows.select("html", "host", "same").mapInArrow(streamed, "host bigint, sketch bigint, stream string").join(small(stored(sizes, "page-parts")), "host", "left")
    dealt = streams.select("host", F.pmod("sketch", parts).alias("part"), parts.alias("parts"), "sketch", "stream").repartition("host", "part").sortWithinPartitions("host", "part", "sketch")
    counted = stored(dealt.mapInArrow(lambda batches: _host_runs(batches, span, least, share), "host bigint, parts bigint, total boolean, lead bigint, n bigint"), "page-counts")
    proposed = stored(counted.where("parts > 1 and not total").select("lead").distinct(), "page-proposals")
    of_host = counted.where("parts > 1 and total").groupBy("host").agg(F.sum("n").alias("sketches"))
    whole = places(rows, proposed, span, broadcast_rows).groupBy("host", "lead").agg(F.count_distinct("sketch").alias("n")).where(F.col("n") >= least)
    whole = whole.join(small(stored(of_host, "page-hosts")), "host").where(F.col("n") >= share * F.col("sketches")).select("lead")
    return stored(counted.where("parts = 1 and not total").select("lead").unionByName(whole), "page-runs")


def _sent(leads: DataFrame, broadcast_rows: int) -> Broadcast | None:
    """The runs in order, sent to the tasks, if a count allows it."""
    if leads.count() > broadcast_rows:
        return None
    return leads.sparkSession.sparkContext.broadcast(np.sort(np.array([x.lead for x in leads.distinct().collect()], np.int64)))


def _among(w: np.ndarray, ordered: np.ndarray) -> np.ndarray:
    """The places of w that hold one of the ordered numbers."""
    if not len(ordered):
        return np.empty(0, np.int64)
    at = np.minimum(np.searchsorted(ordered, w), len(ordered) - 1)
    return np.flatnonzero(ordered[at] == w)


def places(rows: DataFrame, leads: DataFrame, span: int, broadcast_rows: int) -> DataFrame:
    """(page, host, sketch, lead, at): where the given runs stand in the pages' streams. They are sent to the tasks if a count allows it, else joined."""
    sent = _sent(leads, broadcast_rows)

    def found(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sub_batches(batches, 256):
            out = [np.empty((5, 0), np.int64)]
            for text, page, host, same in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                blocks = page_blocks(text)
                w = _windows(_hashes(_stream(blocks)), span, host)
                at = _among(w, sent.value) if sent else np.arange(len(w))
                sketch = _sketch(blocks, same, span) if len(at) else 0
                out.append(np.stack([np.full(len(at), page), np.full(len(at), host), np.full(len(at), sketch), w[at], at]))
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in np.concatenate(out, axis=1)], names=["page", "host", "sketch", "lead", "at"])

    all_places = rows.select("html", "page", "host", "same").mapInArrow(found, "page bigint, host bigint, sketch bigint, lead bigint, at bigint")
    return all_places if sent else all_places.join(leads, "lead", "left_semi")


def main_texts(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", span: int = 6, broadcast_rows: int = 1_000_000, least: int = 3, share: float = 0.25, part_chars: int = 1_000_000) -> DataFrame:
    """(id_col, url_col, text, n_chars, covered_tokens) of every page. least, share: how many of a host's pages a run is on, near copies counted once. broadcast_rows: runs are sent to the tasks only after a count within it. part_chars: see `repeated_runs`."""
    host = F.coalesce(F.lower(F.regexp_extract(F.col(f"`{url_col}`"), r"^(?:[A-Za-z][A-Za-z0-9+.-]*:)?//(?:[^/?#@]*@)?([^/?#:]+)", 1)), F.lit(""))
    body = F.coalesce(F.col(f"`{html_col}`").cast("string"), F.lit(""))
    rows = pages.select(F.col(f"`{id_col}`").cast("long").alias("id"), F.col(f"`{url_col}`").cast("string").alias("url"), body.alias("html"), F.xxhash64(F.coalesce(F.col(f"`{url_col}`").cast("string"), F.lit("")), body).alias("page"), F.xxhash64(host).alias("host"), F.xxhash64(body).alias("same"))
    runs = repeated_runs(rows, span, broadcast_rows, least, share, part_chars)
    sent = _sent(runs, broadcast_rows)

    def extracted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sub_batches(batches, 256):
            texts, hits = [], []
            for text, host, found in zip(*(batch.column(k).to_pylist() for k in (2, 3, 4)), strict=True):
                blocks = page_blocks(text)
                covered = _among(_windows(_hashes(_stream(blocks)), span, host), sent.value) if sent else found
                t, n = settled(blocks, covered, span)
                texts.append(t)
                hits.append(n)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64()), pa.array(hits, pa.int64())], names=["id", "url", "text", "n_chars", "covered_tokens"])

    if sent:
        whole = rows.withColumn("covered", F.lit(None).cast("array<bigint>"))
    else:
        covered = places(rows, runs, span, broadcast_rows).groupBy(F.col("page").alias("of")).agg(F.collect_set("at").alias("covered"))
        whole = rows.join(covered, rows.page == covered["of"], "left")
    out = whole.select("id", "url", "html", "host", "covered").mapInArrow(extracted, "id bigint, url string, text string, n_chars bigint, covered_tokens bigint")
    return out.select(F.col("id").alias(id_col), F.col("url").alias(url_col), "text", "n_chars", "covered_tokens")
