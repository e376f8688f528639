"""Main text of web pages: container rules first, a suffix array over each host for the rest.

A page is cut into blocks. Blocks inside an article (or main) element are content, blocks
in menus, footers, adverts and the like are not. What neither rule reaches is settled by
the host: the word streams of those blocks, over all pages of the host, with or without an article, are
the texts of a suffix array. Article text isn't among them: a copy of an article is no boilerplate. A substring of RUN words or more that occurs on another page too is boilerplate,
and the words that no such substring covers are kept. Every repeated substring of RUN words or more
is made of repeated ones of just RUN words, so that sorting the suffixes to that depth covers
the same words; and that is grouping them by their first RUN words, so the array is never in one
task, however many pages a host has.
"""

from __future__ import annotations

import html as html_codes
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridsqueeze.llm.common import BROADCAST_ROWS, clear_names, mix64, written

#: Words of the shortest run that counts as repeated.
RUN = 8
# fixed values: element names of HTML
RAW = ("script", "style", "noscript", "template", "svg", "iframe", "object", "textarea", "select", "title", "canvas", "math")
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark nobr q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
CHROME = frozenset("nav header footer aside form menu dialog button head fieldset".split())
MAIN = frozenset("article main".split())
#: Start tags that end an open paragraph; and elements that end another of their kind.
ENDS_P = frozenset("address article aside blockquote details dialog div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
ENDS_SAME = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
#: Elements that such an end doesn't reach beyond.
SCOPES = frozenset("article main div section ul ol dl table td th body aside nav form header footer".split())
#: Names in class, id or role of containers that are something other than the article.
CHROME_WORDS = frozenset("ad ads advert adverts advertisement advertising sponsor sponsored promo banner nav navbar navigation menu breadcrumb breadcrumbs header masthead footer sidebar aside widget related recommended share sharing social newsletter subscribe subscription signup login cookie cookies consent gdpr notice notices popup modal overlay comment comments disqus respond reply replies pagination pager toolbar copyright legal disclaimer skip search complementary contentinfo".split())
#: Names of containers that hold the article beside one of those, as in has-sidebar.
AROUND = frozenset("has with without no not hide hidden show is layout page content contents body main wrapper container article post entry site template theme".split())
_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<(" + "|".join(RAW) + r")\b(?:[^>\"']|\"[^\"]*\"|'[^']*')*>.*?(?:</\1\s*>|\Z)|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|\Z)|<[!?/][^>]*(?:>|\Z)|[^<]+|<", re.S | re.I)
_LABEL = re.compile(r"(?:^|\s)(?:class|id|role)\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s>]+)", re.I)
_HIDDEN = re.compile(r"(?:^|\s)hidden(?:\s|=|$)|aria-hidden\s*=\s*[\"']?true|display\s*:\s*none", re.I)
_PART = re.compile(r"[A-Z]?[a-z]+|[A-Z]+")

CONTENT, OPEN, DROP = 2, 1, 0


def named_chrome(attributes: str) -> bool:
    """Whether class, id or role name a menu, sidebar, notice, advert, comment list and the like, or the element is hidden."""
    if not attributes:
        return False
    for label in _LABEL.findall(attributes):
        for name in label.strip("\"'").split():
            parts = [p.lower() for p in _PART.findall(name)]
            if not CHROME_WORDS.isdisjoint(parts) and AROUND.isdisjoint(parts):
                return True
    return bool(_HIDDEN.search(attributes))


def blocks(page: str) -> list[tuple[int, str]]:
    """(kind, text) of each block in page order; white space inside a text is one space, and empty blocks are left out.

    kind is CONTENT inside an article, DROP in containers that are no content, OPEN elsewhere.
    A container that is left out for its name only, not for its element, doesn't hide an
    article in it; an article's own header is part of it. Unclosed elements end with their parent
    or where HTML implies their end, a cut-off page where it ends.
    """
    out: list[tuple[int, str]] = []
    held: list[str] = []
    held_kind = OPEN
    stack: list[tuple[str, int, bool]] = []  # element, kind outside it, whether it is inline
    kind, by_name = OPEN, False  # by_name: what is left out here is left out for a name

    def flush() -> None:
        if held:
            if text := " ".join(html_codes.unescape("".join(held)).split()):
                out.append((held_kind, text))
            held.clear()

    def end(i: int) -> None:
        nonlocal kind
        kind = stack[i][1]
        del stack[i:]

    for m in _TOKEN.finditer(page):
        name = m.group(3)
        if name is None:
            token = m.group()
            if kind != DROP:
                if token[0] != "<" or token == "<":
                    if not held:
                        held_kind = kind
                    held.append(token)
                elif m.group(1) and held:
                    held.append(" ")
            continue
        name = name.lower()
        inline = name in INLINE
        if m.group(2):  # an end tag
            if not inline:
                flush()
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] == name:
                    if not inline or stack[i][2]:
                        end(i)
                    break
                if inline and not stack[i][2]:
                    break
            continue
        attributes = m.group(4)
        if name in VOID or attributes.endswith("/"):
            if held and not inline:
                held.append(" ")
            continue
        if inline:
            if kind != DROP and named_chrome(attributes):
                stack.append((name, kind, True))
                kind, by_name = DROP, False
            elif stack and stack[-1][2] and stack[-1][0] == name:
                stack.append((name, kind, True))
            continue
        flush()
        closes = ("p",) if name in ENDS_P else ENDS_SAME.get(name, ())
        for i in range(len(stack) - 1, -1, -1):
            if stack[i][0] in closes or stack[i][2]:
                end(i)
            elif stack[i][0] in SCOPES:
                break
        if kind == DROP:
            inner = CONTENT if by_name and name in MAIN else DROP
        elif name in CHROME and not (name == "header" and kind == CONTENT):
            inner, by_name = DROP, False
        elif name not in MAIN and name not in ("body", "html") and named_chrome(attributes):
            inner, by_name = DROP, True
        else:
            inner = CONTENT if name in MAIN or "main" in attributes and re.search(r"role\s*=\s*[\"']?main", attributes, re.I) else kind
        stack.append((name, kind, False))
        kind = inner
    flush()
    return out


def host_of(url: str | None) -> str:
    """Lower-case host without port; empty if there is none."""
    rest = (url or "").split("://", 1)[-1]
    return re.split(r"[/?#:]", rest, maxsplit=1)[0].lower()


def open_words(found: list[tuple[int, str]]) -> list[str]:
    """The words of the blocks that no container rule settles, on pages with an article too: what these repeat is boilerplate of the host."""
    return [w for k, t in found if k == OPEN for w in t.split(" ")]


def run_codes(words: list[str], run: int) -> np.ndarray:
    """A 64-bit code of the `run` words from each position (fewer at the end; a short stream is one run)."""
    if not words:
        return np.zeros(0, np.int64)
    from pandas.util import hash_array

    h = hash_array(np.asarray(words, dtype=object), categorize=True)
    n = max(1, len(h) - run + 1)
    code = np.zeros(n, np.uint64)
    for k in range(min(run, len(h))):
        code = code * np.uint64(0x9E3779B97F4A7C15) + h[k : k + n]
    return mix64(code + np.uint64(min(run, len(h)))).astype(np.int64)


def join_blocks(found: list[tuple[int, str]], covered: np.ndarray | None) -> str:
    """The text of a page: its articles' blocks, or else the words of open blocks that no repeated run covers."""
    if any(k == CONTENT for k, _ in found):
        return " ".join(t for k, t in found if k == CONTENT)
    words = open_words(found)
    if covered is None or not len(covered):
        return " ".join(words)
    return " ".join(w for w, c in zip(words, covered, strict=True) if not c)


def suffixes(pages: DataFrame, run: int = RUN) -> DataFrame:
    """Rows (host, code, key): every run of the open words of pages (key, url, html), once per page."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            hosts, codes, ids = [], [], []
            for pid, url, page in zip(*(b.column(c).to_pylist() for c in ("key", "url", "html")), strict=True):
                words = open_words(blocks(page)) if page else []
                if words:
                    c = np.unique(run_codes(words, run))
                    codes.append(c)
                    hosts += [host_of(url)] * len(c)
                    ids += [pid] * len(c)
            yield pa.RecordBatch.from_arrays([pa.array(hosts, pa.string()), pa.array(np.concatenate(codes) if codes else [], pa.int64()), pa.array(ids, pa.int64())], ["host", "code", "key"])

    return pages.mapInArrow(emit, "host string, code long, key long")


def main_text(pages: DataFrame, run: int = RUN) -> DataFrame:
    """Rows (page_id, url, text, n_chars), one for every page.

    pages needs page_id, url and html; extra columns are ignored. A null or empty html has an
    empty text; pages without url share the empty host; rows that repeat a page_id are one page to
    the suffix array and each get their text; rows without a page_id are pages told apart by what
    they hold. Runs count as repeated only if different pages share them, so a page is never
    its own boilerplate. An empty table gives no rows.
    """
    pages = clear_names(pages, "page_id", "url", "html")
    pages = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    pages = pages.withColumn("key", F.when(F.col("page_id").isNull(), F.xxhash64("url", "html")).otherwise(F.xxhash64("page_id")))
    seen = written(suffixes(pages, run), "html-suffixes")
    repeated = seen.groupBy("host", "code").agg(F.min("key").alias("lo"), F.max("key").alias("hi")).where("lo <> hi").select("host", "code")
    repeated = written(repeated, "html-repeated")
    n = repeated.count()
    if n:
        side = F.broadcast(repeated) if n <= BROADCAST_ROWS else repeated
        marks = seen.join(side, ["host", "code"], "left_semi").groupBy(F.col("key").alias("m_key")).agg(F.collect_set("code").alias("codes"))
        pages = pages.join(marks, F.col("key") == F.col("m_key"), "left").drop("m_key")
    else:
        pages = pages.withColumn("codes", F.lit(None).cast("array<long>"))

    def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = []
            for page, codes in zip(b.column("html").to_pylist(), b.column("codes").to_pylist(), strict=True):
                found = blocks(page) if page else []
                covered = None
                if codes and all(k != CONTENT for k, _ in found) and (words := open_words(found)):
                    at = np.flatnonzero(np.isin(run_codes(words, run), np.array(codes, np.int64)))
                    covered = np.zeros(len(words), bool)
                    for k in range(min(run, len(words))):
                        covered[at + k] = True
                texts.append(join_blocks(found, covered))
            yield pa.RecordBatch.from_arrays([b.column("page_id"), b.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return pages.mapInArrow(finish, "page_id long, url string, text string, n_chars long")
