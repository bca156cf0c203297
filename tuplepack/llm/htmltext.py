"""Main text of web pages by differencing against the pages with the nearest URLs.

A page is cut into blocks (lines of text), each with its slot: the path of elements that it stands in.
Pages are ordered by host and URL path; each is compared with the NEAR pages before and after it on its
host. Block sequences are aligned by longest common subsequence of slot and text, and blocks shared
with any of these pages are deleted. Paragraphs and headings inside an article or main element stay, since a mirror page may share them
rightly, and pages whose whole outlines agree aren't compared. What no other page shares is deleted if
the markup itself says that it is no main text: menus, headers, footers, sidebars, notices, adverts,
forms and reader comments by element, role or class; so hosts of one page are served too.
"""

from __future__ import annotations

import re
from bisect import bisect_left
from html import unescape
from typing import NamedTuple
from urllib.parse import urlsplit

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tuplepack.llm import _common as C

_TOKEN = re.compile(r"<!--.*?(?:-->|$)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*+)>|<(/?)([a-zA-Z][^\s/>]*)([^>]*)>|<[!?][^>]*>", re.S)
_ATTR = re.compile(r"([a-zA-Z_:][-\w:.]*)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
_RAW = {"script", "style", "textarea", "title", "noscript", "template", "iframe", "svg", "math", "object", "noembed", "noframes", "xmp"}
_ENDS = {t: re.compile(rf"</{t}\s*[^>]*>", re.I) for t in _RAW}
_VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
_DROP = {"nav", "footer", "aside", "form", "menu", "button", "select", "dialog", "head", "audio", "video", "canvas", "datalist", "fieldset"}
_INLINE = set("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q ruby rp rt s samp small span strike strong sub sup time tt u var wbr img".split())
_PROSE = {"p", "h1", "h2", "h3", "h4", "h5", "h6", "li", "pre", "blockquote", "td", "th", "dt", "dd", "figcaption"}
_ROLES = {"navigation", "banner", "contentinfo", "complementary", "search", "dialog", "alert", "alertdialog", "menu", "menubar", "form", "status", "toolbar"}
_NAMES = set(
    "ad ads advert adverts advertisement banner sponsored promo nav navbar navigation menu breadcrumb breadcrumbs "
    "header footer sidebar cookie cookies notice notices form newsletter share related".split()
)
_COMMENT_NAMES = {"comment", "comments", "commentlist", "replies"}
_WORD = re.compile(r"[a-z]+")
#: Pages compared on either side.
NEAR = 16
#: Successive pages that are compared in one piece.
CHUNK = 256


def _excluded(tag: str, attrs: str, in_article: bool) -> str:
    """Why an element's content is no main text: '' (it may be), 'comments', 'side' (aside) or 'page'."""
    if tag == "aside":
        return "side"
    if tag in _DROP or tag == "header" and not in_article:
        return "page"
    if not attrs or tag in ("html", "body"):
        return ""
    for m in _ATTR.finditer(attrs):
        name = m[1].lower()
        value = (m[2] or m[3] or m[4] or "").lower()
        if name == "hidden" or name == "aria-hidden" and value == "true" or name == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value):
            return "page"
        if name == "role" and value in _ROLES:
            return "page"
        if name in ("class", "id") and tag not in ("main", "p", "h1", "h2", "h3", "h4", "h5", "h6"):
            words = set(_WORD.findall(value))
            if words & _COMMENT_NAMES:
                return "comments"
            if words & _NAMES and tag != "article" and not (in_article and "header" in words):
                return "page"
    return ""


class Block(NamedTuple):
    """A line of text, the path of its elements, and whether it is inside an article or main element, a paragraph
    or heading, and marked as no main text."""

    text: str
    slot: str
    inside: bool
    prose: bool
    marked: bool


def blocks(html: str | None) -> list[Block]:
    """All blocks of a page in page order; scripts, styles and the like have none."""
    out: list[Block] = []
    if not html:
        return out
    stack: list[tuple[str, str, str]] = []  # tag, why excluded, name in the path
    bufs: tuple[list[str], list[str]] = ([], [])  # text that may be main text, and marked text
    state = [0, 0, 0]  # excluded, landmark and prose elements open
    n, at = len(html), 0

    def say(text):
        bufs[state[0] > 0].append(text)

    def flush():
        for marked, buf in enumerate(bufs):
            if buf:
                text = " ".join(unescape("".join(buf)).split())
                buf.clear()
                if text:
                    out.append(Block(text, "/".join([x for *_, x in stack]), state[1] > 0, state[2] > 0, bool(marked)))

    def count(tag, why, by):
        state[0] += by * bool(why)
        state[1] += by * (tag in ("article", "main") and why == "")
        state[2] += by * (tag in _PROSE)

    def pop_to(k):
        while len(stack) > k:
            count(*stack.pop()[:2], -1)

    while at < n:
        m = _TOKEN.search(html, at)
        if not m:
            say(html[at:])
            break
        if m.start() > at:
            say(html[at : m.start()])
        at = m.end()
        tag = (m[2] or m[5] or "").lower()
        if not tag:
            continue
        closing, attrs = (m[1] or m[4]), (m[3] or m[6] or "")
        if tag in _RAW and not closing:
            if not attrs.rstrip().endswith("/") or tag not in ("svg", "math", "object"):
                end = _ENDS[tag].search(html, at)
                at = end.end() if end else n
            continue
        if tag == "br":
            say(" ")
            continue
        if tag in _INLINE and not (attrs and not closing):
            if closing:
                k = next((i for i in range(len(stack) - 1, -1, -1) if stack[i][0] == tag), -1)
                if k >= 0 and k == len(stack) - 1:
                    pop_to(k)
            continue
        if closing:
            k = next((i for i in range(len(stack) - 1, -1, -1) if stack[i][0] == tag), -1)
            if tag not in _INLINE:
                flush()
            if k >= 0:
                pop_to(k)
            continue
        if tag not in _INLINE:
            flush()
            if tag in _PROSE or tag in ("div", "section", "article", "ul", "ol", "table", "main", "header", "footer", "nav", "aside", "form"):
                while stack and stack[-1][0] in ("p", "h1", "h2", "h3", "h4", "h5", "h6"):
                    pop_to(len(stack) - 1)
            if tag == "li" and stack and stack[-1][0] == "li":
                pop_to(len(stack) - 1)
        why = _excluded(tag, attrs, state[1] > 0)
        if tag in ("article", "main") and not why and state[0] and not any(w in ("comments", "side") for _, w, _ in stack):
            pop_to(next(i for i, (_, w, _) in enumerate(stack) if w))  # an unclosed menu or advert ends here
        if tag in _VOID or attrs.endswith("/") and tag not in ("p", "div"):
            continue
        if tag in _INLINE and not why:
            continue
        stack.append((tag, why, f"{tag}.{attrs.strip().lower()}" if attrs and tag not in ("html", "body") else tag))
        count(tag, why, 1)
    flush()
    return out


def main_lines(found: list[Block]) -> list[int]:
    """Numbers of the unmarked blocks: those of the article if the page has one, else of the whole page."""
    free = [i for i, x in enumerate(found) if not x.marked]
    return [i for i in free if found[i].inside] or free


def common_subsequence(a: list, b: list) -> list[int]:
    """Positions in ``a`` of a longest common subsequence of ``a`` and ``b``.

    By matching pairs where they are few; else the problem is halved, with rows of lengths kept as bits,
    until they are.
    """
    lo, n, m = 0, len(a), len(b)
    while lo < min(n, m) and a[lo] == b[lo]:
        lo += 1
    while lo < min(n, m) and a[n - 1] == b[m - 1]:
        n, m = n - 1, m - 1
    ends = [*range(lo)], [*range(n, len(a))]
    a, b = a[lo:n], b[lo:m]
    often: dict = {}
    for y in b:
        often[y] = often.get(y, 0) + 1
    if sum(often.get(x, 0) for x in a) <= 500_000 or len(a) < 2:
        inner = _by_pairs(a, b)
    else:
        half = len(a) // 2
        front, back = _lengths(a[:half], b), _lengths(a[half:][::-1], b[::-1])[::-1]
        cut = int(np.argmax(front + back))
        inner = common_subsequence(a[:half], b[:cut]) + [half + i for i in common_subsequence(a[half:], b[cut:])]
    return ends[0] + [lo + i for i in inner] + ends[1]


def _lengths(a: list, b: list) -> np.ndarray:
    """Length of a longest common subsequence of ``a`` with each prefix of ``b``."""
    where: dict = {}
    for j, y in enumerate(b):
        where.setdefault(y, []).append(j)
    masks = {}
    for y, js in where.items():
        bits = np.zeros(len(b) + 8, np.uint8)
        bits[js] = 1
        masks[y] = int.from_bytes(np.packbits(bits, bitorder="little").tobytes(), "little")
    full = (1 << len(b)) - 1
    v = full
    for x in a:
        u = v & masks.get(x, 0)
        v = ((v + u) | (v - u)) & full
    bits = np.unpackbits(np.frombuffer(v.to_bytes(len(b) // 8 + 1, "little"), np.uint8), bitorder="little")[: len(b)]
    return np.concatenate(([0], np.cumsum(1 - bits.astype(np.int64))))


def _by_pairs(a: list, b: list) -> list[int]:
    where: dict = {}
    for j, y in enumerate(b):
        where.setdefault(y, []).append(j)
    tails: list[int] = []
    links: list[tuple[int, int]] = []  # (position in a, link before)
    last: list[int] = []
    for i, x in enumerate(a):
        for j in reversed(where.get(x, ())):
            k = bisect_left(tails, j)
            links.append((i, last[k - 1] if k else -1))
            if k == len(tails):
                tails.append(j)
                last.append(len(links) - 1)
            else:
                tails[k] = j
                last[k] = len(links) - 1
    out, at = [], last[-1] if last else -1
    while at >= 0:
        out.append(links[at][0])
        at = links[at][1]
    return out[::-1]


def _place(url: str | None) -> tuple[str, str]:
    try:
        u = urlsplit(url or "")
        return (u.hostname or "").lower(), "/".join(p for p in u.path.split("/") if p)
    except ValueError:
        return "", url or ""


def shared_lines(lines: list[int], guarded: list[bool], others: list[list[int]]) -> list[int]:
    """Numbers of the lines to delete, given those of the pages nearby."""
    shared: set[int] = set()
    mine = set(lines)
    for other in others:
        common = mine.intersection(other)
        if common and other != lines:
            at = [i for i, x in enumerate(lines) if x in common]
            found = common_subsequence([lines[i] for i in at], [x for x in other if x in common])
            shared.update(at[i] for i in found)
    return sorted(i for i in shared if not guarded[i])


def _hash(text: str) -> int:
    return xxhash.xxh3_64_intdigest(text.encode("utf-8", "surrogatepass")) - (1 << 63)


def differences(pages: DataFrame, id_col: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """Settled (pk, n_blocks, n_shared, n_marked, n_cut, cut): per distinct page its blocks, those that differencing
    deletes, those that are marked, and the deleted ones that nothing else excludes, with their numbers."""
    src = _keyed(pages, id_col, url, html)

    def outline(it):
        for b in C.batches(it):
            out = []
            for u, h in zip(b.column(1).to_pylist(), b.column(2).to_pylist()):
                found = blocks(h)
                main = set(main_lines(found))
                flags = [int(x.inside and x.prose and not x.marked) | x.marked << 1 | (i in main) << 2 for i, x in enumerate(found)]
                out.append((*_place(u), [_hash(f"{x.slot} {x.text}") for x in found], flags))
            cols = list(zip(*out)) or [[]] * 4
            kinds = (pa.string(), pa.string(), pa.list_(pa.int64()), pa.list_(pa.int8()))
            yield pa.RecordBatch.from_arrays([b.column(3), *(pa.array(c, k) for c, k in zip(cols, kinds))], names=["pk", "host", "path", "lines", "flags"])

    outlines = src.mapInArrow(outline, "pk long, host string, path string, lines array<long>, flags array<byte>").dropDuplicates(["pk"])
    order = ["host", "path", "pk"]
    ranged = C.settle(outlines.repartitionByRange(*order).withColumn("part", F.spark_partition_id()))
    parts = ranged.groupBy("part").agg(F.count("*").alias("n"))
    offsets = parts.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before"))  # a row a part
    at = F.row_number().over(Window.partitionBy("part").orderBy(*order)) - 1
    placed = ranged.withColumn("at", at).join(F.broadcast(offsets), "part").withColumn("at", F.col("at") + F.col("before")).drop("part", "before")
    # a page goes to its chunk, and as a neighbour to the one before or after
    mine, inside = F.floor(F.col("at") / CHUNK), F.col("at") % CHUNK
    chunks = F.array_compact(F.array(mine, F.when((inside < NEAR) & (mine > 0), mine - 1), F.when(inside >= CHUNK - NEAR, mine + 1)))
    dealt = placed.withColumn("chunk", F.explode(chunks)).select("chunk", "at", "host", "pk", "lines", "flags")
    dealt = dealt.repartition(C.task_count(pages), "chunk").sortWithinPartitions("chunk", "at")

    def compare(it):
        held: list[tuple] = []

        def settle_chunk():
            rows = []
            for k, (chunk, pos, host, pk, lines, flags) in enumerate(held):
                if pos // CHUNK != chunk:
                    continue
                others = [o[4] for o in held[max(0, k - NEAR) : k + NEAR + 1] if o[1] != pos and abs(o[1] - pos) <= NEAR and o[2] == host]
                gone = shared_lines(lines, [f & 1 == 1 for f in flags], others)
                cut = [i for i in gone if flags[i] & 4]
                rows.append((pk, len(lines), len(gone), sum(f >> 1 & 1 for f in flags), len(cut), cut))
            cols = list(zip(*rows)) or [[]] * 6
            kinds = (pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int32(), pa.list_(pa.int32()))
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=["pk", "n_blocks", "n_shared", "n_marked", "n_cut", "cut"])

        for b in C.batches(it):
            for row in zip(*(c.to_pylist() for c in b.columns)):
                if held and held[0][0] != row[0]:
                    yield settle_chunk()
                    held = []
                held.append(row)
        if held:
            yield settle_chunk()

    out = C.settle(dealt.mapInArrow(compare, "pk long, n_blocks int, n_shared int, n_marked int, n_cut int, cut array<int>"))
    C.drop_settled(ranged)
    return out


def _keyed(pages: DataFrame, id_col: str, url: str, html: str) -> DataFrame:
    return pages.select(F.col(f"`{id_col}`").alias("page_id"), F.col(f"`{url}`").alias("url"), F.col(f"`{html}`").alias("html"), F.xxhash64(f"`{id_col}`", f"`{url}`", f"`{html}`").alias("pk"))


def extract(pages: DataFrame, id_col: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """(page_id, url, text, n_chars) of every page: main blocks joined by line breaks.

    Null and empty pages have empty texts; a null URL has an empty host and path; repeated rows are
    treated alike and never compared with each other; an empty table gives no rows.
    """
    src = _keyed(pages, id_col, url, html)
    decided = differences(pages, id_col, url, html).where("n_cut > 0").select("pk", "cut")
    schema = T.StructType([pages.schema[id_col], pages.schema[url], T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())])

    def text_of(it):
        for b in C.batches(it):
            texts = []
            for h, cut in zip(b.column(2).to_pylist(), b.column(4).to_pylist()):
                drop, found = set(cut or ()), blocks(h)
                texts.append("\n".join(found[i].text for i in main_lines(found) if i not in drop))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=schema.names)

    may, rest = C.route(src, C.sieve(decided, "pk"), "pk")
    whole = rest.withColumn("cut", F.lit(None).cast("array<int>")).unionByName(may.join(decided, "pk", "left").select("page_id", "url", "html", "pk", "cut"))
    return whole.mapInArrow(text_of, schema)


def op6_htmltext(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(C.read_table(spark, sf_dir, "pages"))
