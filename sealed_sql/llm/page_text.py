"""Main text of HTML pages, with a host's repeated substrings as the judge of doubtful text.

A page is read into blocks by a linear scan of its markup.  Structure drops menus, headers, footers, sidebars, notices, adverts, forms,
reader comments, scripts and styles: by element and role anywhere, by class and id names for block elements alone once inside an article.
All other text (sure text within article or main or a container named like content, and doubtful text) goes
through the host's suffix order: a substring of RUN or more tokens that stands in at least PAGES distinct texts of the host, and in SHARE
of them, is boilerplate.  The order is needed only to depth RUN: the stretches of equal heads of RUN tokens make up the maximal repeats, so
no host is a single task.  Heads are compared only where their anchor (the least hash of GRAM tokens among them) stands in as many texts of
the host, which no repeat can miss.  Near copies (similarity 0.8 of the texts, as in chosen_path) count as one text, so versions of an article
do not erase each other.  Covered tokens are removed and the unique runs stay.

Defined cases: null and empty html give an empty text; copies of a page count as one; doubtful blocks shorter than RUN tokens are compared
whole, and go if SHORT_SHARE of the host's texts have them (shorter sure blocks stay); pages without a host in their url are not compared
with each other; repeated rows get equal results; unclosed elements end with their parent, an unclosed tag or comment with the page; an
article in a form around the page, and main anywhere, are read; very long pages are read whole.
"""

from __future__ import annotations

import hashlib
import html as entities
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chosen_path, common, text_hash

#: Tokens of the shortest repeat, and of the hashes that find candidates for it.
RUN, GRAM = 12, 5
#: A repeat stands in at least PAGES distinct texts of the host (near copies are one) and in this share of its texts; a short block in SHORT_SHARE.
PAGES, SHARE, SHORT_SHARE = 3, 0.05, 0.5
#: Rows up to which the small side of a join is broadcast.
MOST_NEAR = 1_000_000
DROP, DOUBT, KEEP = 0, 1, 2
#: Verdicts whose text is looked up in the host's repeats.
JUDGED = (DOUBT, KEEP)
_STEP = 1 << 20

#: Element names by their role in a page.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template svg math textarea iframe object canvas video audio title xmp".split())
CHROME = frozenset("nav aside footer form dialog menu head select button datalist fieldset map".split())
SURE = frozenset("article main".split())
BLOCKS = frozenset("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead title tr ul".split())
CHROME_ROLES = frozenset("navigation banner contentinfo complementary search dialog alertdialog alert menu menubar toolbar form".split())
CHROME_NAMES = frozenset(
    "ad ads adv advert advertisement advertising adbox adslot banner breadcrumb breadcrumbs comment comments commentlist consent cookie cookies copyright disclaimer disqus dropdown feedback footer gdpr header"
    " legal login masthead menu menubar modal nav navbar navigation newsletter notice notices notification pager pagination popup promo promoted recommended related reply replies respond search share sharing sidebar signup"
    " skip social sponsor sponsored subscribe subscription tabs toolbar topbar widget widgets".split()
)
SURE_NAMES = frozenset("article articlebody content post story entry maincontent bodytext".split())
#: Parts of a name that make "header" the heading of an article, and first parts that tell of a neighbour.
CONTENT_PARTS = frozenset("article content entry main page post section story".split())
ABOUT_PARTS = frozenset("has is no not with without".split())
_TOKEN = re.compile(r"""<!--(?:-?>|.*?(?:--!?>|\Z))|<(/?)([a-zA-Z][^\s/>]*+)((?:=\s*+(?:"[^"]*+"|'[^']*+')?+|[^>=])*+)(?:>|\Z)|<[!?/][^>]*+(?:>|\Z)|[^<]++|<""", re.S)
_MARKED = re.compile(r"class|id|role", re.I)
_ATTR = re.compile(r"""([^\s=/"'>][^\s=/>]*+)(?:\s*+=\s*+(?:"([^"]*+)"|'([^']*+)'|([^\s>]*+)))?+""")
_PARTS = re.compile(r"[a-z]+")


def _chrome(token: str, sure: bool) -> bool:
    """Whether a class or id names something beside the article; within sure text its first or last part has to say so."""
    parts = _PARTS.findall(token)
    if not parts or parts[0] in ABOUT_PARTS:
        return False
    hits = CHROME_NAMES.intersection(parts if not sure else (parts[0], parts[-1]))
    return bool(hits - {"header"} if not CONTENT_PARTS.isdisjoint(parts) else hits)


def _kind(name: str, attrs: str, inside: int) -> int | None:
    """What an element says about its text; None: nothing."""
    if name in CHROME or (name == "header" and inside != KEEP):
        return DROP
    if attrs and _MARKED.search(attrs):
        named = name not in ("html", "body", "article", "main", "header") and (inside != KEEP or name in BLOCKS)
        for m in _ATTR.finditer(attrs):
            key, value = m[1].lower(), (m[2] or m[3] or m[4] or "").lower()
            if key == "hidden" or (key == "aria-hidden" and value == "true") or (key == "role" and value in CHROME_ROLES):
                return DROP
            if key in ("class", "id") and named:
                tokens = value.split()
                if any(_chrome(t, inside == KEEP) for t in tokens):
                    return DROP
                if any(not SURE_NAMES.isdisjoint(_PARTS.findall(t)) for t in tokens):
                    return KEEP
            if key == "role" and value in ("main", "article"):
                return KEEP
    return KEEP if name in SURE else None


def _around(stack: list[tuple[str, int]]) -> str:
    """The element that made the text around it go."""
    k = len(stack)
    while k and stack[k - 1][1] == DROP:
        k -= 1
    return stack[k][0]


def blocks(page: str | None) -> list[tuple[int, bool, str]]:
    """(verdict, heading, text) of each non-empty block, in order."""
    out: list[tuple[int, bool, str]] = []
    parts: list[str] = []
    stack: list[tuple[str, int]] = []
    open_: Counter[str] = Counter()
    verdict, heading = DOUBT, False

    def flush() -> None:
        if parts:
            text = " ".join("".join(parts).split())
            if text and verdict != DROP:
                out.append((verdict, heading, text))
            parts.clear()

    at, page = 0, page or ""
    size = len(page)
    while at < size:
        m = _TOKEN.match(page, at)
        at = m.end()
        if m[2] is None:
            piece = m[0]
            if (piece[0] != "<" or piece == "<") and verdict != DROP:
                parts.append(entities.unescape(piece) if "&" in piece else piece)
            continue
        name = m[2].lower()
        if name in BLOCKS:
            flush()
        elif name == "br":
            parts.append(" ")
        if m[1]:
            if open_[name]:
                while stack:
                    last, _ = stack.pop()
                    open_[last] -= 1
                    if last == name:
                        break
                outer = stack[-1][1] if stack else DOUBT
                if outer != verdict:
                    flush()
                    verdict = outer
        elif name in RAW:
            if not m[3].endswith("/") or name not in ("svg", "math"):
                close = re.compile(rf"</{re.escape(name)}(?![a-z0-9-])[^>]*+(?:>|\Z)", re.I).search(page, at)
                at = close.end() if close else size
        elif name not in VOID:
            if name == "p" and stack and stack[-1][0] == "p":
                open_[stack.pop()[0]] -= 1
                verdict = stack[-1][1] if stack else DOUBT
            if verdict == DROP and not (name == "main" or (name == "article" and _around(stack) == "form")):
                kind = DROP
            else:
                kind = _kind(name, m[3], verdict)
            if kind is not None and kind != verdict:
                flush()
                verdict = kind
            stack.append((name, verdict))
            open_[name] += 1
        heading = bool(stack) and stack[-1][0] in ("h1", "h2")
    flush()
    return out


def _tokens(text: str) -> np.ndarray:
    """A 64-bit hash of each token between single blanks; long texts in pieces cut between tokens."""
    raw, out, at = text.encode("utf-8", "surrogatepass"), [], 0
    while at <= len(raw):
        end = len(raw) if len(raw) - at <= _STEP else raw.rfind(b" ", at, at + _STEP)
        end = raw.find(b" ", at) if end < 0 else end
        end = len(raw) if end < 0 else end
        x = np.frombuffer(raw, np.uint8, end - at, at)
        up, down = text_hash._power(len(x) + 1)
        cut = np.flatnonzero(x == 32)
        start, stop = np.concatenate([[0], cut + 1]), np.concatenate([cut, [len(x)]])
        total = np.zeros(len(x) + 1, dtype=np.uint64)
        np.cumsum((x.astype(np.uint64) + np.uint64(1)) * up[: len(x)], dtype=np.uint64, out=total[1:])
        out.append(text_hash.mix((total[stop] - total[start]) * down[start] + (stop - start).astype(np.uint64)))
        at = end + 1
    return np.concatenate(out)


def _hashes(t: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """A hash of the tokens of each range."""
    up, down = text_hash._power(len(t) + 1)
    total = np.zeros(len(t) + 1, dtype=np.uint64)
    np.cumsum(t * up[: len(t)], dtype=np.uint64, out=total[1:])
    return text_hash.mix((total[end] - total[start]) * down[start] + (end - start).astype(np.uint64))


def _least(x: np.ndarray, width: int) -> np.ndarray:
    """The least of every ``width`` consecutive values."""
    w = 1
    while 2 * w <= width:
        x, w = np.minimum(x[:-w], x[w:]), 2 * w
    return np.minimum(x[: len(x) - (width - w)], x[width - w :]) if w < width else x


def windows(pages: list[list[tuple[int, bool, str]]], hosts: list[int]) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(page, block, short, at, anchors, heads) of the judged blocks of each page: the hash of every RUN tokens of a block with its place, and
    the least hash of GRAM tokens among them; or the hash of a whole short block.

    The pages' blocks are hashed as one stream of tokens.  Equal heads have equal anchors, and neighbouring heads mostly share theirs, so
    anchors are few; both are salted with the host.
    """
    owner, place, texts, doubt = [], [], [], []
    for p, found in enumerate(pages):
        for i, (verdict, _, text) in enumerate(found):
            if verdict in JUDGED:
                owner.append(p)
                place.append(i)
                texts.append(text)
                doubt.append(verdict == DOUBT)
    if not texts:
        return
    owner, place, doubt = np.array(owner), np.array(place, np.int32), np.array(doubt)
    t = _tokens(" ".join(texts))
    size = np.array([x.count(" ") + 1 for x in texts])
    end = np.cumsum(size)
    start = end - size
    block = np.repeat(np.arange(len(texts)), size)
    salt = text_hash.mix(np.array(hosts, np.int64).view(np.uint64))
    whole = np.flatnonzero(doubt & (size < RUN))
    runs = np.arange(max(0, len(t) - RUN + 1))
    runs = runs[runs + RUN <= end[block[runs]]]
    heads = _hashes(t, np.concatenate([runs, start[whole]]), np.concatenate([runs + RUN, end[whole]]))
    anchors = heads.copy()
    if len(runs):
        grams = np.arange(len(t) - GRAM + 1)
        anchors[: len(runs)] = _least(_hashes(t, grams, grams + GRAM), RUN - GRAM + 1)[runs]
    block = np.concatenate([block[runs], whole])
    at = np.concatenate([runs - start[block[: len(runs)]], np.zeros(len(whole), runs.dtype)]).astype(np.int32)
    short = np.arange(len(block)) >= len(runs)
    page = owner[block]
    heads, anchors = text_hash.mix(heads + salt[page]), text_hash.mix(anchors + salt[page])
    order = np.argsort(page, kind="stable")
    cut = np.flatnonzero(np.diff(page[order])) + 1
    for part in np.split(order, cut):
        if len(part):
            yield int(page[part[0]]), place[block[part]], short[part], at[part], anchors[part], heads[part]


def _chunks(found: Iterator[list[tuple[int, bool, str]]]) -> Iterator[list[list[tuple[int, bool, str]]]]:
    """Consecutive pages with about _STEP characters."""
    out, size = [], 0
    for f in found:
        out.append(f)
        size += sum(len(x[2]) for x in f)
        if size >= _STEP:
            yield out
            out, size = [], 0
    if out:
        yield out


def _page(found: list[tuple[int, bool, str]]) -> int:
    return int.from_bytes(hashlib.blake2b("\n".join(x[2] for x in found).encode("utf-8", "surrogatepass"), digest_size=8).digest(), "little", signed=True)


def _near(df: DataFrame, most: int) -> DataFrame:
    """df as the small side of a join, if it is small."""
    return F.broadcast(df) if df.count() <= most else df


def repeated(rows: DataFrame) -> DataFrame:
    """(id, covers): of each page with boilerplate its array of (block, at): where RUN tokens (or a whole shorter block) start that the host repeats.

    ``rows``: site (hash of the host; null: no host), id (hash of the html), html.
    """

    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sites, pages, anchors = b.column(0).to_pylist(), [], []
            for part in _chunks(blocks(t.as_py()) for t in b.column(2)):
                first = len(pages)
                pages += [_page(f) for f in part]
                anchors += [np.zeros(0, np.int64)] * len(part)
                for p, _, _, _, a, _ in windows(part, sites[first : first + len(part)]):
                    anchors[first + p] = np.unique(a).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(pages, pa.int64()), pa.array(anchors, pa.list_(pa.int64()))], names=["site", "id", "page", "anchors"])

    known = rows.where("site is not null").select("site", "id", "html")
    sketches = common.materialize(known.mapInArrow(sketch, "site long, id long, page long, anchors array<long>"), "page-sketches")
    sites = sketches.select("site", "page").distinct().groupBy("site").agg(F.count(F.lit(1)).alias("texts"))
    each = sketches.select("site", "id", "page", F.explode("anchors").alias("anchor"))
    hot = common.materialize(each.groupBy("anchor").agg(F.min("page").alias("a"), F.max("page").alias("z")).where("a <> z").select("anchor"), "page-anchors")
    often = each.join(_near(hot, MOST_NEAR), "anchor").select("site", "anchor", "page").distinct().groupBy("site", "anchor").agg(F.count(F.lit(1)).alias("n"))
    often = often.join(sites, "site").where((F.col("n") >= PAGES) & (F.col("n") >= SHARE * F.col("texts")))  # at least as many texts as classes
    often = common.materialize(often.select("anchor"), "page-often")
    doubted = common.materialize(each.join(_near(often, MOST_NEAR), "anchor").groupBy("site", "id", "page").agg(F.collect_set("anchor").alias("hot")), "page-candidates")

    def places(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sites, heads, texts = b.column(0).to_pylist(), [], []
            for part in _chunks(blocks(t.as_py()) for t in b.column(4)):
                first = len(texts)
                texts += ["\n".join(x[2] for x in f) for f in part]
                heads += [[]] * len(part)
                for p, block, short, at, anchors, h in windows(part, sites[first : first + len(part)]):
                    hit = np.flatnonzero(np.isin(anchors, np.array(b.column(3)[first + p].as_py(), np.int64).view(np.uint64)))
                    heads[first + p] = [{"block": x, "short": y, "at": z, "head": w} for x, y, z, w in zip(block[hit].tolist(), short[hit].tolist(), at[hit].tolist(), h[hit].view(np.int64).tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*b.columns[:3], pa.array(heads, pa.list_(place)), pa.array(texts, pa.string())], names=["site", "id", "page", "heads", "text"])

    place = pa.struct([("block", pa.int32()), ("short", pa.bool_()), ("at", pa.int32()), ("head", pa.int64())])
    pages = known.join(_near(doubted, MOST_NEAR // 8), ["site", "id"]).select("site", "id", "page", "hot", "html")
    read = common.materialize(pages.mapInArrow(places, "site long, id long, page long, heads array<struct<block:int,short:boolean,at:int,head:long>>, text string"), "page-heads")
    classes = chosen_path.join(read.select("page", "text").groupBy("page").agg(F.first("text").alias("text")), "page", "text").select("page", F.coalesce("class_id", "page").alias("class"))
    classes = common.materialize(classes.dropDuplicates(["page"]), "page-classes")
    heads = read.select("site", "id", "page", F.inline("heads"))
    count = heads.select("site", "short", "head", "page").distinct().join(_near(classes, MOST_NEAR), "page").groupBy("site", "short", "head", "class").agg(F.count(F.lit(1)).alias("n"))
    count = count.groupBy("site", "short", "head").agg(F.count(F.lit(1)).alias("classes"), F.sum("n").alias("pages")).where(F.col("classes") >= PAGES).join(sites, "site")
    shared = count.where(F.when(F.col("short"), F.col("pages") >= SHORT_SHARE * F.col("texts")).otherwise(F.col("classes") >= SHARE * F.col("texts")))
    shared = common.materialize(shared.select("head", "short"), "page-repeats")
    found = heads.join(_near(shared, MOST_NEAR), ["head", "short"]).groupBy("id", "block").agg(F.sort_array(F.collect_set("at")).alias("at"))
    return found.groupBy("id").agg(F.collect_list(F.struct("block", "at")).alias("covers"))


def _assemble(b: list[tuple[int, bool, str]], covered: dict[int, list[int]]) -> str:
    out = []
    for i, (_, _, text) in enumerate(b):
        if i in covered:
            hidden = {p + k for p in covered[i] for k in range(RUN)}
            text = " ".join(t for k, t in enumerate(text.split(" ")) if k not in hidden)
        if text:
            out.append(text)
    return "\n".join(out)


def extract(pages: DataFrame, key: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """(key, url, text, n_chars) of every page."""
    common.ship(pages.sparkSession)
    kind = pages.schema[key].dataType.simpleString()
    host = F.lower(F.regexp_extract(F.col(url), r"^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)", 1))
    site = F.when(F.length(host) > 0, F.xxhash64(host))
    rows = pages.select(F.col(key).alias("key"), F.col(url).alias("url"), site.alias("site"), F.xxhash64(F.coalesce(F.col(html), F.lit("")), site).alias("id"), F.col(html).alias("html"))
    covers = common.materialize(repeated(rows), "page-covers")

    def decide(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            text = [_assemble(blocks(t.as_py()), {c["block"]: c["at"] for c in cov or []}) for t, cov in zip(b.column(2), b.column(3).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*b.columns[:2], pa.array(text, pa.string())], names=["key", "url", "text"])

    out = rows.join(_near(covers, MOST_NEAR // 8), "id", "left").select("key", "url", "html", "covers").mapInArrow(decide, f"key {kind}, url string, text string")
    return out.select(F.col("key").alias(key), F.col("url").alias(url), "text", F.char_length("text").cast("long").alias("n_chars"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(common.table(spark, sf_dir, "pages"))
