"""Main text of web pages by template deduction over equivalence classes.

Roles.  A page is a sequence of tokens: tags, told apart by their path of open
elements, and text nodes, told apart by path and text.  The occurrence vector
of a role lists how often it occurs on each page of its host; pages of equal content
(their text before deduction) count once, so that copies make no template.

Classes.  Roles of a host with equal vectors form an equivalence class; the
vectors are compared by an order-free digest, so a host of any size is one
grouped aggregate and never meets in one task.  A class is valid when at
least ``least`` pages support it and it holds a tag.  A class whose roles lie in
several other classes is split by these, so that each part nests in one.  Text
roles of valid classes are the template's own words; everything between is a slot.

Extraction.  Slots are read in page order, within ``article`` or ``main``
where a page has them, without template words and without the elements
that carry menus, notices, adverts, forms, comments and the like by tag, role
or class name.

Defined cases: null or empty html gives an empty text; a null or odd url is a
host of its own name ""; unclosed and truncated markup is read as far as it
goes; tied and repeated pages are extracted alike; extra columns are ignored.
"""

from __future__ import annotations

import html
import re

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import SLICE_BYTES, cut, slices

TOKEN = re.compile(
    r"""<!--.*?(?:-->|\Z)|<(?P<raw>script|style|title|textarea|noscript|template)\b[^>]*>.*?(?:</(?P=raw)\s*>|\Z)|<!\[CDATA\[(?P<data>.*?)\]\]>|<[!?][^>]*(?:>|\Z)"""
    r"""|<(?P<end>/?)(?P<name>[a-zA-Z][^\s/>]*)(?P<rest>(?:[^>"']|"[^"]*"|'[^']*')*)>|<(?P<odd>/?[a-zA-Z][^>]*)(?:>|\Z)|[^<]+|<""",
    re.S | re.I,
)
ATTRIBUTE = re.compile(r"""([a-zA-Z-]+)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""")
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
#: Opening one of these ends an open paragraph.
ENDS_P = frozenset("address article aside blockquote div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
SAME_ENDS = {"li": "li", "dt": "dt dd", "dd": "dt dd", "tr": "tr td th", "td": "td th", "th": "td th", "option": "option"}
FENCES = frozenset("ul ol table dl select article section div main body td th".split())
MAIN = frozenset(("article", "main"))
ASIDE_TAGS = frozenset("head nav footer aside form button select iframe object svg canvas audio video dialog menu map datalist".split())
ASIDE_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())
ASIDE_WORDS = re.compile(
    r"(?:^|[\s_-])(?:ad|ads|advert\w*|adsense|sponsor\w*|promo\w*|banner|nav|navbar|navigation|menu|breadcrumbs?|sidebar|side|aside|footer|header|masthead|cookies?|consent|gdpr|notice|notices|alert|popup|modal|overlay"
    r"|comments?|commentlist|disqus|replies|respond|share|sharing|social|related|recommended|newsletter|subscribe|signup|login|search|pagination|pager|toolbar|widget|skip)(?:$|[\s_-])",
    re.I,
)
HOST = r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)"


class Token:
    """One tag or text node: its role, the role it stands in, and how extraction treats it."""

    __slots__ = ("aside", "block", "main", "parent", "role", "text")

    def __init__(self, role: int, parent: int, text: str | None, aside: bool, main: bool, block: int):
        self.role, self.parent, self.text, self.aside, self.main, self.block = role, parent, text, aside, main, block


def _hash(*parts: object) -> int:
    return xxhash.xxh64_intdigest("\x00".join(map(str, parts)).encode("utf-8", "surrogatepass")) - (1 << 63)


def _set_aside(name: str, attributes: str, in_main: bool) -> bool:
    if name in ASIDE_TAGS or name == "header" and not in_main:
        return True
    if not attributes:
        return False
    found = {k.lower(): a or b or c for k, a, b, c in ATTRIBUTE.findall(attributes)}
    if found.get("role", "").lower() in ASIDE_ROLES or found.get("aria-hidden") == "true" or re.search(r"(?:^|\s)hidden(?:\s|=|$)", attributes):
        return True
    if name in MAIN or name in ("html", "body"):
        return False
    return any(ASIDE_WORDS.search(found.get(k, "")) for k in ("class", "id"))


def tokens(page: str | None) -> list[Token]:
    out: list[Token] = []
    stack: list[tuple[str, int, bool, bool]] = []  # name, role, aside, main
    block = 0

    def top():
        return stack[-1] if stack else ("", 0, False, False)

    def pop_to(names: set[str], fences: frozenset) -> None:
        for i in range(len(stack) - 1, -1, -1):
            if stack[i][0] in names:
                del stack[i:]
                return
            if stack[i][0] in fences:
                return

    for m in TOKEN.finditer(page or ""):
        name = m["name"]
        if name is None and m["odd"]:
            name = re.match(r"/?([a-zA-Z][^\s/>]*)", m["odd"])[1]
            closing, rest = m["odd"].startswith("/"), ""
        elif name is not None:
            closing, rest = bool(m["end"]), m["rest"]
        if name is None:
            text = m["data"] if m["data"] is not None else None if m[0][0] == "<" and len(m[0]) > 1 else m[0]
            if text is None or not text.strip():
                if text and out and out[-1].text is not None:
                    out[-1].text += " "
                elif text:  # space between tags still parts two words of a block
                    out.append(Token(0, 0, " ", top()[2], top()[3], block))
                continue
            _, role, aside, main = top()
            out.append(Token(_hash("t", role, " ".join(text.split())), role, text, aside, main, block))
            continue
        name = name.lower()
        if name not in INLINE:
            block += 1
        if closing:
            if any(s[0] == name for s in stack):
                while stack.pop()[0] != name:
                    pass
            continue
        if name in ENDS_P:
            pop_to({"p"}, FENCES)
        if name in SAME_ENDS:
            pop_to(set(SAME_ENDS[name].split()), FENCES - {"td", "th"} if name in ("tr", "td", "th") else FENCES)
        _, above, aside, main = top()
        role = _hash("e", above, name)
        out.append(Token(role, above, None, aside, main, block))
        if name in VOID or rest.rstrip().endswith("/") and name not in INLINE | ENDS_P:
            continue
        stack.append((name, role, aside or _set_aside(name, rest, main), main or name in MAIN or 'role="main"' in rest.lower()))
    return out


def main_text(page: str | None, template: frozenset[int] = frozenset()) -> str:
    return _slots(tokens(page), template)


def _slots(found: list[Token], template: frozenset[int] = frozenset()) -> str:
    within = any(t.main and t.text is not None and t.text.strip() and not t.aside for t in found)
    blocks: dict[int, list[str]] = {}
    for t in found:
        if t.text is not None and not t.aside and (t.main or not within) and t.role not in template:
            blocks.setdefault(t.block, []).append(t.text)
    parts = (" ".join(html.unescape("".join(b)).split()) for b in blocks.values())
    return " ".join(p for p in parts if p)


def _with_host(pages: DataFrame) -> DataFrame:
    return pages.select("page_id", "url", F.lower(F.coalesce(F.regexp_extract("url", HOST, 1), F.lit(""))).alias("host"), F.coalesce("html", F.lit("")).alias("html"))


def roles(pages: DataFrame) -> DataFrame:
    """host, content, role, parent, is_text, n: occurrences of each role on each page; content is a hash of its text."""
    schema = "host string, content bigint, role bigint, parent bigint, is_text boolean, n bigint"
    types = [pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.bool_(), pa.int64()]

    def run(batches):
        for whole in batches:
            for b in slices(whole, "html", SLICE_BYTES // 4):
                rows = []
                for host, page in zip(*(b.column(i).to_pylist() for i in range(2)), strict=True):
                    seen: dict[int, list] = {}
                    found = tokens(page)
                    content = _hash(_slots(found))
                    for t in found:
                        if t.role:
                            seen.setdefault(t.role, [t.parent, t.text is not None, 0])[2] += 1
                    rows += [(host, content, r, p, x, n) for r, (p, x, n) in seen.items()]
                cols = list(zip(*rows, strict=True)) or [()] * 6
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types, strict=True)], ["host", "content", "role", "parent", "is_text", "n"])

    return _with_host(pages).select("host", "html").mapInArrow(run, schema)


def deduce(pages: DataFrame, *, least: int = 3) -> DataFrame:
    """host, role, is_text, class_id, parent_class, support: the roles of all valid classes, nested."""
    vector = F.bit_xor(F.xxhash64("content", "n"))
    once = roles(pages).groupBy("host", "content", "role", "is_text").agg(F.min("parent").alias("parent"), F.max("n").alias("n"))
    by_role = once.groupBy("host", "role", "is_text").agg(F.min("parent").alias("parent"), F.count("*").alias("support"), vector.alias("v"), F.sum("n").alias("total"))
    by_role = cut(by_role.filter(F.col("support") >= least).withColumn("class_id", F.xxhash64("host", "v", "support", "total")), "roles")
    above = by_role.select("host", F.col("role").alias("parent"), F.col("class_id").alias("parent_class"))
    nested = by_role.join(above, ["host", "parent"], "left").withColumn("outer", F.when(F.col("parent_class") != F.col("class_id"), F.col("parent_class")))
    valid = nested.groupBy("class_id").agg(F.bool_or(~F.col("is_text")).alias("has_tag")).filter("has_tag")
    return nested.join(valid, "class_id", "left_semi").select("host", "role", "is_text", "class_id", F.col("outer").alias("parent_class"), "support")


def extract(pages: DataFrame, *, least: int = 3) -> DataFrame:
    """page_id, url, text, n_chars of every page."""
    # cut: the join's sides are then plain exchanges, so that Spark can split the pages of a hot host among tasks
    template = cut(deduce(pages, least=least).filter("is_text").groupBy("host").agg(F.collect_set("role").alias("template")), "template")
    both = _with_host(pages).join(template, "host", "left").select("page_id", "url", "html", "template")

    def run(batches):
        for whole in batches:
            for b in slices(whole, "html", SLICE_BYTES // 4):
                texts = [main_text(p, frozenset(t or ())) for p, t in zip(b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True)]
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], ["page_id", "url", "text", "n_chars"])

    return both.mapInArrow(run, "page_id bigint, url string, text string, n_chars bigint")
