"""Main text of web pages by site template removal.

A tolerant walk over the markup keeps a stack of block elements. Every container's subtree is hashed together
with the page's host, menus, footers and adverts included; subtrees are counted in Spark by the distinct pages (told
apart by their text) that hold them, and those on ``min_pages`` pages of a host or more are deleted as template.
What is on too few pages for that (a small host, an advert that changes) goes by rules: element, role, class or
id. Where a page marks its article, or else its main part, only that part counts, and the prose elements in it
(paragraphs, headings, lists, table cells) are never deleted as template, as copies of an article repeat them.

``ExtractParams(rules=False, marks=False)`` leaves the work to the count alone.

Character references are decoded, white space inside a block becomes one space, blocks are trimmed and
joined in page order by a newline.

Defined results: a null or empty html gives the empty text; a page without an article or main part gives the
text of its body; a null url is a host of its own, the empty one; repeated rows repeat their result and count
once for a template; an empty table gives no rows; other columns aren't read.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import kept
from .url_filter import host_of

# fixed values: element names by how the walk treats them
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup html legend li main menu nav ol optgroup option p pre section summary table tbody td tfoot th thead tr ul".split()
)
DROPPED = frozenset("nav aside footer form button canvas dialog menu head object audio video datalist map fieldset".split())
PROSE = frozenset("header hgroup ul ol dl p h1 h2 h3 h4 h5 h6 li dd dt pre blockquote td th tr tbody thead tfoot caption figcaption summary html body article main".split())
DROPPED_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())
# fixed values: words of a class or id that mark what isn't main text
DROPPED_WORDS = frozenset(
    "ad ads adv advert adverts advertisement advertisements advertising adbox adsense sponsor sponsored sponsors promo promos promotion banner banners sidebar sidebars sidenav nav navbar navigation menu menus submenu breadcrumb breadcrumbs footer cookie cookies consent gdpr notice notices disclaimer popup popups modal overlay newsletter subscribe subscription signup social share sharing related recommended recommendations comment comments commentlist disqus respond reply replies pagination pager widget widgets copyright login skip toolbar".split()
)
OUTER_WORDS = frozenset("header masthead topbar search".split())  # only outside the article or main part
_CLOSES_P = BLOCK - {"html", "body", "head", "option", "optgroup"}
_SELF_CLOSING = {"li": ("li", ("ul", "ol", "menu", "dir")), "dt": ("dt dd", ("dl",)), "dd": ("dt dd", ("dl",)), "tr": ("tr td th", ("table",)), "td": ("td th", ("tr", "table")), "th": ("td th", ("tr", "table")), "option": ("option", ("select",))}

_TOKEN = re.compile(
    r"<!--(?s:.*?)(?:-->|\Z)"
    r"|<(script|style|textarea|title|iframe|noscript|noembed|noframes|template|svg|math|select)\b(?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+>(?s:.*?)(?:</\1\s*>|\Z)"
    r"|<(/?)([a-z][a-z0-9:-]*)((?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)>"
    r"|<(/?)([a-z][a-z0-9:-]*)([^>]*)>"
    r"|<[!?/][^>]*>",
    re.I,
)
_ATTRIBUTE = re.compile(r"""(class|id|role|style|hidden|aria-hidden)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?(?=[\s/"']|$)""", re.I)
_WORD = re.compile(r"[a-z0-9]+")


@dataclass(frozen=True)
class ExtractParams:
    """``rules``: drop by element, role, class and id; ``marks``: only the article or main part counts, and its prose stays.
    Up to ``most_broadcast`` template subtrees (64 bits each) are broadcast; beyond, pages are joined with theirs."""

    min_pages: int = 5
    most_broadcast: int = 200_000
    rules: bool = True
    marks: bool = True


def _unwanted(name: str, attributes: str, in_root: bool) -> bool:
    if name in DROPPED or (name == "header" and not in_root):
        return True
    if not attributes.strip() or name in ("html", "body", "main"):
        return False
    for key, value in _ATTRIBUTE.findall(attributes):
        key, value = key.lower(), value.strip("\"'").lower()
        if key == "hidden" or (key == "aria-hidden" and value == "true") or (key == "style" and "display:none" in value.replace(" ", "")):
            return True
        if key == "role" and value in DROPPED_ROLES:
            return True
        if key in ("class", "id"):
            words = _WORD.findall(value)
            if any(w in DROPPED_WORDS or (w in OUTER_WORDS and not in_root) for w in words):
                return True
    return False


class _Open:
    """An open element. ``unwanted``: its text isn't main text; ``silent``: an unwanted inline element or what is in one."""

    __slots__ = ("begin", "name", "parts", "root", "silent", "unwanted")

    def __init__(self, name: str, unwanted: bool, root: str, begin: int, silent: bool = False):
        self.name, self.unwanted, self.root, self.begin, self.silent, self.parts = name, unwanted, root, begin, silent, []


def walk(page: str, host: str = "", dead: frozenset[int] = frozenset(), params: ExtractParams = ExtractParams()) -> tuple[list[str], list[int]]:
    """(blocks of the main text, hashes of the subtrees that may be template) of a page, without the dead subtrees."""
    blocks: list[tuple[str, str]] = []  # text and the kind of root it stands in
    subtrees: list[int] = []
    stack = [_Open("", False, "", 0)]
    line: list[str] = []

    def flush() -> None:
        if line:
            text = " ".join(html.unescape("".join(line)).split())
            line.clear()
            if text:
                if not stack[-1].unwanted:
                    blocks.append((text, stack[-1].root))
                stack[-1].parts.append(text)

    def close(count: int) -> None:
        for _ in range(count):
            if not stack[-1].silent:
                flush()
            gone = stack.pop()
            if not gone.parts:
                continue
            mark = xxhash.xxh64_intdigest("\x00".join([host, gone.name, *gone.parts]).encode("utf-8", "replace")) >> 1
            stack[-1].parts.append(f"\x01{mark:x}")
            if gone.name in ("html", "body", "article", "main") or (gone.name in PROSE and gone.root and not gone.unwanted):
                continue
            if mark in dead:
                del blocks[gone.begin :]
            else:
                subtrees.append(mark)

    at = 0
    for token in _TOKEN.finditer(page):
        if token.start() > at and not stack[-1].silent:
            line.append(page[at : token.start()])
        at = token.end()
        name = (token[3] or token[6] or "").lower()
        if not name:
            if token[1] and not stack[-1].silent:
                line.append(" ")
            continue
        closing, attributes = token[2] or token[5], token[4] or token[7] or ""
        if name in VOID:
            if not stack[-1].silent:
                if name == "hr":
                    flush()
                elif name == "br":
                    line.append(" ")
            continue
        block = name in BLOCK
        if closing:
            for depth in range(len(stack) - 1, 0, -1):
                if stack[depth].name == name:
                    close(len(stack) - depth)
                    break
                if not block and stack[depth].name in BLOCK:
                    break
            else:
                if block and not stack[-1].silent:
                    flush()  # a closing tag with nothing to close still parts two blocks
            continue
        top = stack[-1]
        if block:
            if name in _CLOSES_P and top.name == "p" and not (top.unwanted and len(stack) > 1 and stack[-2].unwanted):
                close(1)
            if name in _SELF_CLOSING:
                own, stops = _SELF_CLOSING[name]
                for depth in range(len(stack) - 1, 0, -1):
                    if stack[depth].name in stops:
                        break
                    if stack[depth].name in own.split():
                        close(len(stack) - depth)
                        break
            if name == "body" and any(x.name == "head" for x in stack):
                close(len(stack) - next(i for i, x in enumerate(stack) if x.name == "head"))
            top = stack[-1]
        unwanted = top.unwanted or name == "head" or (params.rules and _unwanted(name, attributes, bool(top.root)))
        if not block and (not unwanted or top.unwanted):
            continue  # an inline element is only kept on the stack where it begins something unwanted
        silent = top.silent or not block
        if not silent:
            flush()
        root = top.root
        if params.marks and not top.unwanted:
            root = top.root if top.root == "article" or name not in ("article", "main") else name
            if not root and 'role="main"' in attributes.lower():
                root = "main"
        stack.append(_Open(name, unwanted, root, len(blocks), silent))
        if attributes.rstrip().endswith("/") and not block:
            close(1)
    if at < len(page) and not stack[-1].silent:
        line.append(page[at:])
    close(len(stack) - 1)
    flush()
    kinds = {root for _, root in blocks}
    want = "article" if "article" in kinds else "main" if "main" in kinds else None
    return [text for text, root in blocks if want is None or root == want or (want == "main" and root == "article")], subtrees


def templates(pages: DataFrame, params: ExtractParams = ExtractParams()) -> DataFrame:
    """(mark, n_pages): subtrees on ``min_pages`` pages of a host or more; a mark is a hash of host and subtree. ``pages`` has host and html.

    Pages of one host with the same main text count once, so copies of an article don't make it a template.
    Pages with a subtree are made distinct before they are counted, partly on the executors, so no host is gathered.
    """

    def hashes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            marks, contents = [], []
            for host, page in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                blocks, found = walk(page.as_py() or "", host, frozenset(), params)
                if found:
                    content = xxhash.xxh64_intdigest("\n".join(blocks).encode("utf-8", "replace")) >> 1
                    own = set(found)
                    marks += own
                    contents += [content] * len(own)
            yield pa.RecordBatch.from_arrays([pa.array(marks, pa.int64()), pa.array(contents, pa.int64())], ["mark", "content"])

    seen = pages.select("host", "html").mapInArrow(hashes, "mark long, content long").distinct()
    return seen.groupBy("mark").agg(F.count("*").alias("n_pages")).where(F.col("n_pages") >= params.min_pages)


def extracted(pages: DataFrame, params: ExtractParams = ExtractParams(), id_col: str = "page_id", url: str = "url", page: str = "html") -> DataFrame:
    """(page_id, url, text, n_chars) of each row."""
    asked = pages.select(F.col(id_col).alias("page_id"), F.col(url).cast("string").alias("url"), F.col(page).cast("string").alias("html"), host_of(F.col(url).cast("string")).alias("host"))
    found = kept(templates(asked, params).select("mark"))
    kind = asked.schema["page_id"].dataType.simpleString()
    schema = f"page_id {kind}, url string, text string, n_chars long"
    if found.count() <= params.most_broadcast:
        shared = pages.sparkSession.sparkContext.broadcast(found.toArrow().column("mark").to_numpy())

        def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            dead = frozenset(shared.value.tolist())
            for batch in batches:
                texts = ["\n".join(walk(p.as_py() or "", h, dead, params)[0]) for h, p in zip(batch.column(3).to_pylist(), batch.column(2), strict=True)]
                yield _result(batch, texts)

        return asked.mapInArrow(extract, schema)

    def marks_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [(k, m) for k, h, p in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True) for m in set(walk(p.as_py() or "", h, frozenset(), params)[1])]
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int64())], ["key", "mark"])

    keyed = asked.withColumn("key", F.xxhash64("host", F.coalesce("html", F.lit(""))))
    own = keyed.select("key", "host", "html").mapInArrow(marks_of, "key long, mark long").join(found, "mark").groupBy("key").agg(F.collect_set("mark").alias("dead"))

    def extract_own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = ["\n".join(walk(p.as_py() or "", h, frozenset(d or ()), params)[0]) for h, p, d in zip(batch.column(3).to_pylist(), batch.column(2), batch.column(4).to_pylist(), strict=True)]
            yield _result(batch, texts)

    return keyed.join(own, "key", "left").select("page_id", "url", "html", "host", "dead").mapInArrow(extract_own, schema)


def _result(batch: pa.RecordBatch, texts: list[str]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array(np.fromiter(map(len, texts), np.int64, len(texts)))], ["page_id", "url", "text", "n_chars"])
