"""Main text of web pages: page structure, and a host suffix array for what structure leaves open."""

from __future__ import annotations

import hashlib
import html
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catseries.llm.wordhash import hash_words, mix
from catseries.session import small_batches, stage

RUN_WORDS = 8  # a repeated substring counts from so many words on, or if it is a whole block
RUN_PAGES = 3  # and if so many pages of a host with distinct contents have it
CHUNK_WORDS = 1 << 19  # words put in suffix order together
HOST_PAGES = 8  # inside articles a run counts on hosts of so many distinct contents, if more than half of them have it

ARTICLE, OPEN, CHROME = 0, 1, 2
_TAG = re.compile(r"<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)([^<>\"']*(?:(?:\"[^\"]*\"|'[^']*')[^<>\"']*)*)>|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)([^<>]*)>|<[!?][^>]*>", re.S)
_ATTRIBUTE = re.compile(r"([a-zA-Z-]+)\s*(?:=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
_RAW = {"script", "style", "noscript", "template", "iframe", "title", "textarea", "svg", "math", "canvas", "object", "select", "option"}
_DROPPED = {"nav", "footer", "aside", "form", "dialog", "menu", "button", "fieldset", "label", "datalist"}
_VOID = {"br", "hr", "img", "input", "meta", "link", "source", "wbr", "area", "base", "col", "embed", "track"}
_TRACKED = {"article", "main", "header", "section", "div", "ul", "ol", "table", "body", "figure", "details"} | _DROPPED
_BLOCK = _TRACKED | {"p", "h1", "h2", "h3", "h4", "h5", "h6", "li", "dl", "dt", "dd", "tr", "td", "th", "thead", "tbody", "tfoot", "caption", "blockquote", "pre", "address", "hgroup", "figcaption", "summary", "br", "hr", "html", "head", "hgroup"}
_ROLES = {"navigation", "banner", "contentinfo", "complementary", "search", "dialog", "alert", "alertdialog", "form", "menu", "menubar", "toolbar"}
#: Words in a class or id that mark what is no article: fixed values.
_MARKS = set(
    "ad ads advert adverts advertisement advertising sponsor sponsored promo promotion banner sidebar menu nav navbar navigation topnav breadcrumb breadcrumbs "
    "cookie cookies consent gdpr notice notices alert newsletter subscribe subscription signup signin login popup modal overlay comment comments commentlist disqus respond reply replies "
    "share sharing social related recommended recommendations footer masthead toolbar pagination pager widget widgets searchbox skip".split()
)
_READERS = set("comment comments commentlist disqus respond reply replies".split())
_SPACE = re.compile(r"\s+")


def _marked(name: str, attributes: str, inside: bool) -> bool:
    """Whether a tag opens something that is no article."""
    if name in _DROPPED or name == "header" and not inside:
        return True
    if not attributes:
        return False
    given = {m[1].lower(): (m[2] or m[3] or m[4] or "").lower() for m in _ATTRIBUTE.finditer(attributes)}
    if "hidden" in given or given.get("aria-hidden") == "true" or "display:none" in given.get("style", "").replace(" ", "") or given.get("role") in _ROLES:
        return name not in ("html", "body")
    words = set(re.split(r"[^a-z0-9]+", f"{given.get('class', '')} {given.get('id', '')}"))
    if name in ("html", "body", "main") or words & {"no", "has", "with"}:
        return False
    if name == "article":
        return bool(words & _READERS)
    return bool(words & _MARKS) or not inside and "header" in words


def blocks(page: str) -> list[tuple[int, str]]:
    """(kind, text) of every block in page order: in an article or main element, open, or chrome. White space is one space."""
    out: list[tuple[int, str]] = []
    parts: list[str] = []
    stack: list[tuple[str, int, int]] = []  # tag, article depth and chrome depth before it
    article = chrome = at = 0
    end = len(page)

    def flush() -> None:
        text = _SPACE.sub(" ", html.unescape("".join(parts))).strip()
        if text:
            out.append((CHROME if chrome else ARTICLE if article else OPEN, text))
        parts.clear()

    while at < end:
        found = _TAG.search(page, at)
        if not found:
            parts.append(page[at:])
            break
        if found.start() > at:
            parts.append(page[at : found.start()])
        at = found.end()
        name = (found[2] or found[5] or "").lower()
        if not name:
            continue
        closing = bool(found[1] or found[4])
        if name in _RAW:
            if not closing and not (found[3] or found[6] or "").endswith("/"):
                stop = re.compile(f"</{name}[^>]*>", re.I).search(page, at)
                at = stop.end() if stop else end
            continue
        if name not in _BLOCK:
            continue
        flush()
        if name not in _TRACKED:
            continue
        if closing:
            for depth in range(len(stack) - 1, -1, -1):
                if stack[depth][0] == name:
                    _, article, chrome = stack[depth]
                    del stack[depth:]
                    break
        else:
            stack.append((name, article, chrome))
            if _marked(name, found[3] or found[6] or "", bool(article)):
                chrome += 1
            elif name in ("article", "main"):
                article += 1
    flush()
    return out


def suffix_classes(words: np.ndarray, owner: np.ndarray, depth: int) -> np.ndarray:
    """Rank of each suffix of the concatenated streams by its first ``depth`` words, by prefix doubling.

    Suffixes end with their stream (``owner``); equal ranks are runs of the suffix
    array whose common prefix has ``depth`` words, or reaches the end of both streams.
    """
    n = len(words)
    _, rank = np.unique(words, return_inverse=True)
    rank = rank.astype(np.int64) + 1
    left = np.bincount(owner)[owner] - (np.arange(n) - np.searchsorted(owner, owner))  # words to the end of the stream
    step = 1
    while step < depth:
        take = min(step, depth - step)
        ahead = np.zeros(n, np.int64)
        has = np.flatnonzero(left > take)
        ahead[has] = rank[has + take]
        _, rank = np.unique(rank * (n + 2) + ahead, return_inverse=True)
        rank = rank.astype(np.int64) + 1
        step += take
    return rank


def _streams(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(word hashes, stream of each, words of each stream)."""
    raw = [t.encode("utf-8", "surrogatepass") for t in texts]
    edges = np.concatenate([[0], np.cumsum([len(r) for r in raw])]).astype(np.int64)
    words, sizes = hash_words(np.frombuffer(b"".join(raw), np.uint8), edges)
    return words, np.repeat(np.arange(len(texts)), sizes), sizes


def _grams(words: np.ndarray, owner: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(positions that begin a run of RUN_WORDS words of their stream or a whole shorter stream, a hash of that run)."""
    n = len(words)
    starts = np.concatenate([[0], np.cumsum(sizes)])
    left = starts[owner + 1] - np.arange(n)
    at = np.flatnonzero((left >= RUN_WORDS) | ((np.arange(n) == starts[owner]) & (sizes[owner] < RUN_WORDS)))
    length = np.minimum(left[at], RUN_WORDS)
    sums = length.astype(np.uint64)
    for k in range(RUN_WORDS):
        has = length > k
        sums[has] = sums[has] * np.uint64(0x9E3779B97F4A7C15) + words[at[has] + k]
    return at, mix(sums).view(np.int64)


_BLOCKS = "array<struct<kind:int,text:string>>"
_PARSED = f"page_id long, url string, page_key long, host string, content long, article boolean, blocks {_BLOCKS}"


def _parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pages as blocks, each read once. ``content`` is a hash of the text outside chrome, so copies under several urls have one."""
    for batch in batches:
        for start in range(0, len(batch), 256):
            part = batch.slice(start, 256)
            found = [blocks(x or "") for x in part.column("html").to_pylist()]
            told = ["\n".join(t for k, t in page if k != CHROME).encode("utf-8", "surrogatepass") for page in found]
            content = [int.from_bytes(hashlib.blake2b(t, digest_size=8).digest(), "big", signed=True) for t in told]
            ends = pa.array(np.concatenate([[0], np.cumsum([len(page) for page in found])]).astype(np.int32))
            kinds, texts = pa.array([k for page in found for k, _ in page], pa.int32()), pa.array([t for page in found for _, t in page], pa.string())
            listed = pa.ListArray.from_arrays(ends, pa.StructArray.from_arrays([kinds, texts], names=["kind", "text"]))
            article = pa.array([any(k == ARTICLE for k, _ in page) for page in found], pa.bool_())
            yield pa.RecordBatch.from_arrays([*(part.column(c) for c in ("page_id", "url", "page_key", "host")), pa.array(content, pa.int64()), article, listed], names=["page_id", "url", "page_key", "host", "content", "article", "blocks"])


def _some(batch: pa.RecordBatch, inside: bool = False) -> list[tuple[int, int, str]]:
    """(row, block, text) of every block outside articles, or of every one ``inside``."""
    column = batch.column("blocks")
    rows = np.repeat(np.arange(len(batch)), column.value_lengths().to_numpy(zero_copy_only=False))
    numbers = np.concatenate([np.arange(n) for n in column.value_lengths().to_pylist()]) if len(rows) else rows
    flat = column.flatten()
    some = np.flatnonzero((flat.field("kind").to_numpy(zero_copy_only=False) == ARTICLE) == inside)
    return list(zip(rows[some].tolist(), numbers[some].tolist(), flat.field("text").take(pa.array(some)).to_pylist(), strict=True))


def _repeats(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Runs outside articles: (host, gram, content) for RUN_PAGES distinct contents of this chunk's pages at most, from one suffix array a chunk.

    With RUN_PAGES of each chunk the union over all chunks reaches RUN_PAGES exactly if the host does.
    """
    held: list[tuple[str, int, str]] = []

    def chunk() -> Iterator[pa.RecordBatch]:
        words, owner, sizes = _streams([t for _, _, t in held])
        if not len(words):
            return
        hosts, host_of = np.unique(np.array([h for h, _, _ in held], object), return_inverse=True)
        page_of = np.array([p for _, p, _ in held], np.int64)
        rank = suffix_classes(words, owner, RUN_WORDS)
        at, gram = _grams(words, owner, sizes)
        # adjacent in suffix order, by host: each class of a host gives its first distinct contents
        key = np.stack([host_of[owner[at]], rank[at], page_of[owner[at]]])
        order = np.lexsort(key[::-1])
        key, gram = key[:, order], gram[order]
        new = np.concatenate([[True], (key[:2, 1:] != key[:2, :-1]).any(0)])
        fresh = np.concatenate([[True], (key[:, 1:] != key[:, :-1]).any(0)])
        nth = np.cumsum(fresh)
        heads = np.flatnonzero(new)
        nth -= np.repeat(nth[heads], np.diff(np.append(heads, len(nth))))
        told = np.flatnonzero(fresh & (nth < RUN_PAGES))
        yield pa.RecordBatch.from_arrays([pa.array(hosts[key[0, told]].tolist(), pa.string()), pa.array(gram[told]), pa.array(key[2, told])], names=["host", "gram", "content"])

    size = 0
    for batch in batches:
        hosts, contents = batch.column("host").to_pylist(), batch.column("content").to_pylist()
        for row, _, text in _some(batch):
            held.append((hosts[row], contents[row], text))
            size += text.count(" ") + 1
            if size > CHUNK_WORDS:
                yield from chunk()
                held.clear()
                size = 0
    yield from chunk()


def _runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Runs of the blocks outside articles: (host, page_key, block, gram, at)."""
    for batch in batches:
        rows = _some(batch)
        words, owner, sizes = _streams([text for _, _, text in rows])
        if len(words):
            at, gram = _grams(words, owner, sizes)
            of, starts = owner[at], np.concatenate([[0], np.cumsum(sizes)])
            pages, numbers = pa.array(np.array([r for r, _, _ in rows])[of]), np.array([n for _, n, _ in rows])[of]
            yield pa.RecordBatch.from_arrays([batch.column("host").take(pages), batch.column("page_key").take(pages), pa.array(numbers.astype(np.int32)), pa.array(gram), pa.array((at - starts[of]).astype(np.int32))], names=["host", "page_key", "block", "gram", "at"])


def boilerplate(parsed: DataFrame, asked: DataFrame | None = None) -> DataFrame:
    """(page_key, block, ats) of blocks outside articles: where in them the runs begin that RUN_PAGES distinct contents of their host share.

    All of ``parsed`` tells what is shared; ``asked``, some of its rows, are looked at (None: all).
    """
    seen = parsed.select("host", "content", "blocks").mapInArrow(_repeats, "host string, gram long, content long").groupBy("host", "gram").agg(F.countDistinct("content").alias("contents"))
    shared = seen.where(F.col("contents") >= RUN_PAGES).select("host", "gram")
    runs = (parsed if asked is None else asked).select("host", "page_key", "blocks").mapInArrow(_runs, "host string, page_key long, block int, gram long, at int")
    return runs.join(shared, ["host", "gram"], "left_semi").groupBy("page_key", "block").agg(F.collect_set("at").alias("ats"))


def _at_edges(at: np.ndarray, owner: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Which of the runs that begin at ``at`` begin or end their stream."""
    starts = np.concatenate([[0], np.cumsum(sizes)])
    of = owner[at]
    return (at == starts[of]) | (at + RUN_WORDS == starts[of + 1])


def _edges(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Runs that begin or end blocks of articles: (host, gram, content), once for each content of this chunk, from one suffix array a chunk."""
    held: list[tuple[str, int, str]] = []

    def chunk() -> Iterator[pa.RecordBatch]:
        words, owner, sizes = _streams([t for _, _, t in held])
        if not len(words):
            return
        hosts, host_of = np.unique(np.array([h for h, _, _ in held], object), return_inverse=True)
        page_of = np.array([p for _, p, _ in held], np.int64)
        rank = suffix_classes(words, owner, RUN_WORDS)
        at, gram = _grams(words, owner, sizes)
        edge = _at_edges(at, owner, sizes)
        at, gram = at[edge], gram[edge]
        key = np.stack([host_of[owner[at]], page_of[owner[at]], rank[at]])
        order = np.lexsort(key[::-1])
        key, gram = key[:, order], gram[order]
        told = np.flatnonzero(np.concatenate([[True], (key[:, 1:] != key[:, :-1]).any(0)]))
        yield pa.RecordBatch.from_arrays([pa.array(hosts[key[0, told]].tolist(), pa.string()), pa.array(gram[told]), pa.array(key[1, told])], names=["host", "gram", "content"])

    size = 0
    for batch in batches:
        hosts, contents = batch.column("host").to_pylist(), batch.column("content").to_pylist()
        for row, _, text in _some(batch, True):
            held.append((hosts[row], contents[row], text))
            size += text.count(" ") + 1
            if size > CHUNK_WORDS:
                yield from chunk()
                held.clear()
                size = 0
    yield from chunk()


def _edge_runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """All runs of the article blocks that begin or end with one of ``grams``: (host, pages, gram, content)."""
    for batch in batches:
        rows = _some(batch, True)
        words, owner, sizes = _streams([text for _, _, text in rows])
        if len(words):
            asked = [set(x) for x in batch.column("grams").to_pylist()]
            at, gram = _grams(words, owner, sizes)
            edges = np.flatnonzero(_at_edges(at, owner, sizes))
            whole = np.zeros(len(rows), bool)
            whole[[o for o, g in zip(owner[at[edges]].tolist(), gram[edges].tolist(), strict=True) if g in asked[rows[o][0]]]] = True
            some = np.flatnonzero(whole[owner[at]])
            pages = pa.array(np.array([r for r, _, _ in rows])[owner[at[some]]])
            yield pa.RecordBatch.from_arrays([batch.column("host").take(pages), batch.column("pages").take(pages), pa.array(gram[some]), batch.column("content").take(pages)], names=["host", "pages", "gram", "content"])


def article_runs(parsed: DataFrame) -> DataFrame:
    """(host, grams): the runs inside articles that more than half of a host's distinct contents share, in blocks that begin or end with such a run.

    Hosts of fewer than HOST_PAGES contents with an article have none.
    """
    articles = parsed.where("article")
    pages = articles.groupBy("host").agg(F.countDistinct("content").alias("pages")).where(F.col("pages") >= HOST_PAGES)
    # dealt by content too, then counted in parts: a run of very many contents is no task's alone
    told = articles.select("host", "content", "blocks").mapInArrow(_edges, "host string, gram long, content long")
    told = told.groupBy("host", "gram").agg(F.countDistinct("content").alias("contents")).where(2 * F.col("contents") > HOST_PAGES)
    edges = told.join(pages, "host").where("2 * contents > pages").groupBy("host", "pages").agg(F.collect_list("gram").alias("grams"))
    runs = articles.select("host", "content", "blocks").join(stage(edges, "article-edges"), "host").select("host", "pages", "grams", "content", "blocks").mapInArrow(_edge_runs, "host string, pages long, gram long, content long")
    shared = runs.groupBy("host", "pages", "gram").agg(F.countDistinct("content").alias("contents")).where("2 * contents > pages")
    return shared.groupBy("host").agg(F.collect_list("gram").alias("grams"))


def _inner(texts: list[str], shared: set[int]) -> list[str]:
    """Article blocks of a page without what ``shared`` runs cover from their first or to their last word.

    Where that is more than half of the words, the page is a copy of an article that the host has in other versions, and stays whole.
    """
    words, owner, sizes = _streams(texts)
    at, gram = _grams(words, owner, sizes)
    ends = np.cumsum(sizes)
    covered = np.zeros(len(words), bool)
    for i in at[[g in shared for g in gram.tolist()]].tolist():
        covered[i : min(i + RUN_WORDS, ends[owner[i]])] = True
    out, gone = [], 0
    for text, end, size in zip(texts, ends.tolist(), sizes.tolist(), strict=True):
        bare = np.flatnonzero(~covered[end - size : end])
        first, last = (bare[0], bare[-1] + 1) if len(bare) else (size, size)
        out.append(" ".join(text.split(" ")[first:last]))
        gone += size - (last - first)
    return texts if 2 * gone > len(words) else out


def _article_texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """page_id, url, text of pages with an article whose host has shared runs (``grams``)."""
    for batch in batches:
        kept = [_inner([b["text"] for b in page if b["kind"] == ARTICLE], set(grams)) for page, grams in zip(batch.column("blocks").to_pylist(), batch.column("grams").to_pylist(), strict=True)]
        yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array([" ".join(t for t in page if t) for page in kept], pa.string())], names=["page_id", "url", "text"])


def _uncovered(text: str, ats: list[int]) -> str:
    """The words of a block that no run covers; a run may end beyond a block shorter than it."""
    words = text.split(" ")
    for at in ats:
        words[at : at + RUN_WORDS] = [None] * len(words[at : at + RUN_WORDS])
    return " ".join(w for w in words if w is not None)


def _open_texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """page_id, url, text of pages without an article: what no run covers of the blocks that no tag marks."""
    for batch in batches:
        texts = []
        for page, gone in zip(batch.column("blocks").to_pylist(), batch.column("gone").to_pylist(), strict=True):
            cut = {g["block"]: g["ats"] for g in gone or ()}
            left = (_uncovered(b["text"], cut[i]) if i in cut else b["text"] for i, b in enumerate(page) if b["kind"] == OPEN)
            texts.append(" ".join(t for t in left if t))
        yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string())], names=["page_id", "url", "text"])


def parse(pages: DataFrame) -> DataFrame:
    """Every row of ``pages`` (page_id, url, html) as blocks, with its host, a hash of its content, and whether it has an article."""
    host = F.coalesce(F.lower(F.regexp_extract("url", "^(?:[a-zA-Z][a-zA-Z0-9+.-]*:)?//(?:[^/@?#]*@)?([^/:?#]+)", 1)), F.lit(""))
    keyed = small_batches(pages).select(F.col("page_id").cast("long").alias("page_id"), "url", F.xxhash64("page_id", "url", "html").alias("page_key"), host.alias("host"), "html")
    return keyed.mapInArrow(_parse, _PARSED)


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url and text of every row of ``pages`` (page_id, url, html).

    Each page is cut into blocks once; what stands in menus, forms, scripts, comments and
    the like is marked by its tags, roles, classes and ids. Each task sorts the suffixes of
    the token streams outside articles that it reads and tells a few contents for each
    run; only those are shuffled, so a host of any size is spread over all tasks. The
    text is that of the article or main element where there is one. Suffix arrays over
    these find runs at the edges of blocks that more than half of the host's distinct
    contents share, which are the host's and not the article's; they are cut, except on
    pages that they cover by more than half, since copies of an article are still articles.
    On other pages unmarked blocks lose the word runs that pages of the host with several
    distinct contents share, and keep all other words.

    Null or empty html: empty text. Null url: host ''. Repeated rows and null ids stay
    as they are; no rows give no rows; other columns are not read.
    """
    parsed = stage(parse(pages), "parsed-pages")
    text = F.array_join(F.transform(F.filter("blocks", lambda b: b["kind"] == ARTICLE), lambda b: b["text"]), " ")
    shared = stage(article_runs(parsed), "article-runs")
    whole = parsed.where("article")
    cut = whole.join(shared, "host").select("page_id", "url", "blocks", "grams").mapInArrow(_article_texts, "page_id long, url string, text string")
    whole = whole.join(shared, "host", "left_anti").select("page_id", "url", text.alias("text")).unionByName(cut)
    rest = parsed.where("NOT article")
    gone = boilerplate(parsed, rest).groupBy(F.col("page_key").alias("gone_key")).agg(F.collect_list(F.struct("block", "ats")).alias("gone"))
    rest = rest.join(stage(gone, "boilerplate"), F.col("page_key") == F.col("gone_key"), "left")
    return whole.unionByName(rest.select("page_id", "url", "blocks", "gone").mapInArrow(_open_texts, "page_id long, url string, text string"))
