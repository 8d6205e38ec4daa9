"""HTML extraction by equivalence classes of tokens.

Tokens are tags, told apart by their path, and text runs with their path. A token's occurrence vector says how often each
page of its host has it; vectors are summed as numbers, so that a host's pages never meet in one task. Tokens of one
host with equal vectors form a class; classes of tags that hold on half of the host's pages or more, nested by their
paths, are the host's template, and runs that stand on nearly all of its differing pages are the template's fixed text,
whatever their length. What lies between template tags are slots. Main text is what the slots hold inside the article, or
on the page where it marks none: blocks outside fixed text and outside elements that by tag, class, id or role are menus,
headers, footers, sidebars, notices, adverts, forms or reader comments; a slot of nothing but ``MENU`` links or more, beside
others, is a menu too. Where a host has few differing pages, its fixed text goes only from outside the article, and only
where it is less than half of a page's text. Hosts with fewer than three are read by their pages' own structure.

Edge cases. Null and empty pages: empty text. A null url: the page has no host and no template. Copies of a page: fixed
text needs differing pages, so copies alone make none. Repeated rows: each has its own result. Unclosed and stray tags are read as
browsers read them; a tag cut off by the end of the page is no text. Long pages are read whole, one at a time. No rows:
no rows. Extra columns are not read.
"""

from __future__ import annotations

import html as entities
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from attrloom.llm.common import read, saved

#: HTML's elements by role.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe xmp noembed noframes svg math template".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr br img".split())
ENDS_P = frozenset("address article aside blockquote center details dialog dir div dl dd dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre section summary table ul li tr td th tbody thead tfoot".split())
LIMITS = frozenset("html body div article section main aside header footer nav table td th li ul ol blockquote form fieldset button dd dt dl figure details".split())
SAME = {"li": ("ul", "ol", "menu"), "dt": ("dl",), "dd": ("dl",), "tr": ("table",), "td": ("tr", "table"), "th": ("tr", "table"), "option": ("select",)}
NEVER = frozenset("head nav aside footer form button select input textarea dialog object canvas audio video map menu".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
UNWANTED = frozenset(
    "nav navbar navigation menu sidebar aside footer header masthead topbar ad ads adv advert adverts advertisement adbox adsense sponsor sponsored promo promotion banner cookie cookies "
    "consent notice notices alert newsletter subscribe subscription signup login share sharing social related recommended recommendations comment comments commentlist disqus reply replies "
    "respond discussion breadcrumb breadcrumbs pagination pager popup modal overlay widget toolbar copyright disclaimer gdpr complementary contentinfo search hidden".split()
)
#: A template's tags hold on this part of a host's pages, its fixed text on that part and on so many bits of differing pages.
TAG_SUPPORT, TEXT_SUPPORT, LEAST_PAGES, LEAST_BITS, MANY_BITS = 0.5, 0.9, 3, 3, 14
MENU = 3
BROADCAST_BYTES = 32_000_000

_TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']|"[^"]*"|'[^']*')*(?=>|\Z)|[^>]*)(?:>|\Z)""", re.S)
_ATTRIBUTE = re.compile(r"""([a-zA-Z_:-]+)\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+)""")
_PARTS = re.compile(r"[a-z0-9]+")


@dataclass(slots=True)
class Element:
    tag: str
    parent: int
    path: str
    unwanted: bool
    by_name: bool = False  # unwanted for its class, id or role alone
    article: bool = False


@dataclass
class Page:
    elements: list[Element] = field(default_factory=lambda: [Element("", -1, "", False)])
    runs: list[tuple[str | None, int, int]] = field(default_factory=list)  # text or a break, its element, its slot position


def _named(attributes: str) -> tuple[bool, bool, str]:
    """Of an element's attributes: unwanted, an article, and what tells it apart in a path."""
    unwanted = article = False
    name = ""
    if "=" not in attributes:
        return " hidden" in attributes.lower(), False, ""
    for m in _ATTRIBUTE.finditer(attributes):
        k, v = m[1].lower(), m[2].strip("\"'").lower()
        if k in ("class", "id", "role", "itemprop", "aria-label"):
            parts = set(_PARTS.findall(v))
            unwanted |= bool(parts & UNWANTED)
            article |= k == "role" and v == "main" or "articlebody" in parts
            if k == "class":
                name = "." + v
        elif k == "style":
            unwanted |= "display:none" in v.replace(" ", "")
        elif k == "aria-hidden":
            unwanted |= v == "true"
    return unwanted, article, name


def parse(html: str) -> Page:
    """Elements in the order of their begin, and text runs with breaks between blocks."""
    page = Page()
    elements, runs = page.elements, page.runs
    stack, at, n = [0], 0, len(html)

    def close(depth: int) -> None:
        if any(elements[e].tag not in INLINE for e in stack[depth:]):
            runs.append((None, stack[-1], len(elements)))
        del stack[depth:]

    def find(tag: str, limits) -> int:
        for d in range(len(stack) - 1, 0, -1):
            t = elements[stack[d]].tag
            if t == tag:
                return d
            if t in limits:
                return 0
        return 0

    def text(piece: str) -> None:
        if piece:
            runs.append((entities.unescape(piece) if "&" in piece else piece, stack[-1], len(elements)))

    while at < n:
        i = html.find("<", at)
        m = _TOKEN.match(html, i) if i >= 0 else None
        while i >= 0 and m is None:
            i = html.find("<", i + 1)
            m = _TOKEN.match(html, i) if i >= 0 else None
        if i < 0:
            text(html[at:])
            break
        text(html[at:i])
        at = m.end()
        tag = m[2]
        if tag is None:
            continue
        tag = tag.lower()
        if m[1]:
            if d := find(tag, () if tag not in INLINE else LIMITS):
                close(d)
            continue
        if tag in ENDS_P and (d := find("p", LIMITS)):
            close(d)
        if tag in SAME and (d := find(tag, SAME[tag])):
            close(d)
        if tag == "br":
            text(" ")
            continue
        unwanted, article, name = _named(m[3]) if m[3] else (False, False, "")
        parent = elements[stack[-1]]
        if tag not in INLINE:
            runs.append((None, stack[-1], len(elements)))
        element = Element(tag, stack[-1], f"{parent.path}/{tag}{name}", unwanted or tag in NEVER or tag in RAW, unwanted and tag not in NEVER, article or tag in ("article", "main"))
        elements.append(element)
        if tag in RAW and not m[3].endswith("/"):
            end = re.compile(rf"</{re.escape(tag)}(?=[\s/>])[^>]*>", re.I).search(html, at)
            at = end.end() if end else n
        elif tag not in VOID and not m[3].endswith("/"):
            stack.append(len(elements) - 1)
    return page


def _hash(*parts: str) -> int:
    return xxhash.xxh64_intdigest("\x1f".join(parts)) - (1 << 63)


def _blocks(page: Page) -> Iterator[tuple[str, int, int]]:
    """``(text, element, slot position)``: runs joined to blocks, white space made single."""
    held: list[str] = []
    element, slot = 0, 0
    for text, e, s in page.runs:
        if text is None:
            if held and (joined := " ".join("".join(held).split())):
                yield joined, element, slot
            held = []
        else:
            if not held:
                element, slot = e, s
            held.append(text)
    if held and (joined := " ".join("".join(held).split())):
        yield joined, element, slot


def tokens(page: Page) -> tuple[dict[int, int], set[int]]:
    """How often the page has each tag token, and its text tokens."""
    tags: dict[int, int] = {}
    for e in page.elements[1:]:
        k = _hash("<", e.path)
        tags[k] = tags.get(k, 0) + 1
    return tags, {_hash("t", page.elements[e].path, text) for text, e, _ in _blocks(page)}


def main_text(page: Page, template: frozenset[int]) -> str:
    elements = page.elements
    n = len(elements)
    holds = [False] * n  # has an article inside
    for i in range(n - 1, 0, -1):
        holds[elements[i].parent] |= holds[i] or elements[i].article
    out, inside, heading, header, link = ([False] * n for _ in range(5))
    slot_of, slot = [0] * (n + 1), 0
    for i in range(1, n):
        e = elements[i]
        p = e.parent
        drop = e.unwanted and not (holds[i] and e.by_name) and e.tag not in ("html", "body")
        in_header = e.tag == "header" or e.by_name and "header" in e.path.rsplit("/", 1)[-1]
        if in_header and inside[p]:
            drop = False
        inside[i] = inside[p] or e.article and not out[p] and not drop
        header[i] = header[p] or in_header
        heading[i] = heading[p] or e.tag in HEADINGS
        out[i] = out[p] or drop or (e.tag == "header" and not inside[p] and not holds[i])
        link[i] = link[p] or e.tag == "a"
        if template and _hash("<", e.path) in template:
            slot += 1
        slot_of[i] = slot
    slot_of[n] = slot
    any_article = any(inside)
    kept: list[tuple[str, int, bool]] = []
    links: dict[int, int] = {}
    running: set[int] = set()
    for text, e, s in _blocks(page):
        if out[e] or any_article and not inside[e] or header[e] and not heading[e]:
            continue
        h = _hash("t", elements[e].path, text) if template else 0
        if template and h in template:
            continue
        k = slot_of[s - 1]
        kept.append((text, k, bool(template) and ~h in template and not inside[e]))
        if link[e]:
            links[k] = links.get(k, 0) + 1
        else:
            running.add(k)
    fixed = sum(len(t) for t, _, maybe in kept if maybe)
    if 2 * fixed < sum(len(t) for t, _, _ in kept):
        kept = [x for x in kept if not x[2]]
    if not any_article and template and running:
        kept = [x for x in kept if x[1] in running or links.get(x[1], 0) < MENU]
    return "\n\n".join(t for t, _, _ in kept)


def _counted(batches):
    """Per host and token of a task: pages, the sum of its vector as a number, and bits of the pages that have it."""
    for batch in batches:
        held: dict[tuple[str, int, bool], list[int]] = {}
        for host, html in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            if not host or not html:
                continue
            key = xxhash.xxh64_intdigest(html)
            bit = 1 << (key % 63)
            tags, texts = tokens(parse(html))
            for token, is_text, count in [(0, False, 1), *((k, False, c) for k, c in tags.items()), *((k, True, 1) for k in texts)]:
                x = held.setdefault((host, token, is_text), [0, 0, 0])
                x[0] += 1
                x[1] = (x[1] + xxhash.xxh64_intdigest(f"{key} {count}")) & 0xFFFFFFFF
                x[2] |= bit
        if held:
            yield pa.RecordBatch.from_pydict(
                {"host": pa.array([k[0] for k in held], pa.string()), "token": pa.array([k[1] for k in held], pa.int64()), "is_text": pa.array([k[2] for k in held], pa.bool_())}
                | {name: pa.array([x[i] for x in held.values()], pa.int64()) for i, name in enumerate(("pages", "vector", "bits"))}
            )


def templates(pages: DataFrame) -> DataFrame:
    """``pages(host, html)`` to ``(host, template)``: the tokens of each host's template. A host's list is bounded by what
    its pages hold on average, as each token is on half of them or more."""
    df = pages.select("host", "html").mapInArrow(_counted, "host string, token long, is_text boolean, pages long, vector long, bits long")
    df = df.groupBy("host", "token", "is_text").agg(F.sum("pages").alias("pages"), F.sum("vector").alias("vector"), F.bit_or("bits").alias("bits"))
    df = saved(df)
    hosts = df.where("token = 0 and not is_text").select("host", F.col("pages").alias("all_pages"), F.bit_count("bits").alias("all_bits"))
    df = df.where("token != 0").join(hosts, "host").where(F.col("pages") >= TAG_SUPPORT * F.col("all_pages")).where(f"all_pages >= {LEAST_PAGES}")
    texts = df.where("is_text").where((F.col("pages") >= TEXT_SUPPORT * F.col("all_pages")) & (F.bit_count("bits") >= TEXT_SUPPORT * F.col("all_bits")) & (F.col("all_bits") >= LEAST_BITS))
    # of a host with few differing pages, told apart by the complement of the number
    texts = texts.withColumn("token", F.when(F.col("all_bits") >= MANY_BITS, F.col("token")).otherwise(F.bitwise_not("token")))
    classes = df.where("not is_text").groupBy("host", "pages", "vector").agg(F.collect_list("token").alias("class")).where(F.size("class") > 1)
    parts = classes.select("host", F.explode("class").alias("token")).union(texts.select("host", "token"))
    return parts.groupBy("host").agg(F.sort_array(F.collect_list("token")).alias("template"))


SCHEMA = "page_id long, url string, text string, n_chars long"


def _extracted(batches):
    known: dict[bytes, frozenset[int]] = {}
    for batch in batches:
        out = []
        for html, template in zip(batch.column(2).to_pylist(), batch.column(3), strict=True):
            if not html:
                out.append("")
                continue
            ids = np.empty(0, np.int64) if not template.is_valid else template.values.to_numpy(zero_copy_only=False)
            if len(known) > 10_000:
                known.clear()
            out.append(main_text(parse(html), known.setdefault(ids.tobytes(), frozenset(ids.tolist())) if len(ids) else frozenset()))
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(out, pa.string()), pa.array([len(t) for t in out], pa.int64())], names=["page_id", "url", "text", "n_chars"])


def extracted(pages: DataFrame, key: str = "page_id") -> DataFrame:
    """A row for each row of ``pages`` with its main text."""
    host = F.nullif(F.lower(F.regexp_extract(F.col("url"), r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/@?#]*@)?([^/:?#]+)", 1)), F.lit(""))
    rows = pages.select(F.col(key).cast("long").alias("page_id"), "url", "html", host.alias("host"))
    found = saved(templates(rows))
    size = found.agg(F.sum(8 * F.size("template") + 64)).first()[0] or 0
    rows = rows.join(F.broadcast(found) if size <= BROADCAST_BYTES else found, "host", "left")
    return rows.select("page_id", "url", "html", "template").mapInArrow(_extracted, SCHEMA)


def query(spark, sf_dir: str) -> DataFrame:
    return extracted(read(spark, sf_dir, "pages"))
