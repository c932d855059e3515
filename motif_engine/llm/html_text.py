"""Main text of web pages by composite text density.

Every DOM node gets a density: characters per tag, adjusted by the share of its
characters that stand inside links and by the page's own link ratio. The sum of the
children's densities picks the subtree that holds the running text; the density of the
body bounds how far the choice climbs to its ancestors. Menus, notices, adverts and the
like are left out of both the densities and the text.

Defined results: null or empty html gives an empty text; a page without any text gives
an empty text; repeated rows give repeated results; columns besides page_id, url and
html are ignored; texts of any length are read whole.
"""

from __future__ import annotations

import html as _html
import math
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

# Element names of the HTML standard.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = "script|style|noscript|iframe|noembed|noframes|xmp|textarea|title"
BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption "
    "figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol optgroup option p "
    "pre section summary table tbody td tfoot th thead tr ul".split())
CLOSES_P = BLOCK - frozenset("body html option optgroup td th tr tbody thead tfoot caption legend summary".split())
#: An opening tag ends the open elements named here, up to the boundary elements.
ENDS = {
    "li": (frozenset(["li"]), frozenset(["ul", "ol", "menu", "dir"])),
    "dt": (frozenset(["dt", "dd"]), frozenset(["dl"])),
    "dd": (frozenset(["dt", "dd"]), frozenset(["dl"])),
    "tr": (frozenset(["tr", "td", "th"]), frozenset(["table"])),
    "td": (frozenset(["td", "th"]), frozenset(["tr", "table"])),
    "th": (frozenset(["td", "th"]), frozenset(["tr", "table"])),
    "option": (frozenset(["option"]), frozenset(["select"])),
}
DROP_TAGS = frozenset(
    "head nav aside footer button input label fieldset dialog menu datalist output progress meter select "
    "svg math template object canvas audio video".split())
#: Left out unless they wrap the article.
WRAPPERS = frozenset(["form"])
DROP_ROLES = frozenset(
    "navigation banner contentinfo complementary search alert alertdialog dialog form menu menubar toolbar status".split())
DROP_WORDS = frozenset(
    "nav navbar navigation menu menubar breadcrumb breadcrumbs sidebar aside rail footer header masthead banner topbar "
    "ad ads adv advert adverts advertisement advertising adslot adsbygoogle sponsor sponsored promo promotion promoted "
    "cookie cookies consent gdpr notice notices notification alert newsletter subscribe subscription signup paywall "
    "social share sharing sharebar related recommended recommendations teaser comment comments commentlist "
    "respond responses reply replies disqus discussion reader popup modal overlay widget widgets toolbar pagination pager "
    "skip login search hidden copyright legal disclaimer tags".split())
#: Words that follow a drop word in the name of such an element (``ad-slot``, but not ``ad-free``).
FURNITURE = frozenset(
    "area bar block body bottom box button buttons btn card cards col column container content cta desktop form frame grid group header heading "
    "holder icon icons inner item items label leaderboard left link links list main mobile module nav note outer overlay panel placement "
    "popup region right row section slot space strip tab tabs text title toggle top unit widget wrap wrapper zone".split())
KEEP_TAGS = frozenset(["html", "body", "article", "main", "h1", "h2", "h3", "h4", "h5", "h6"])
#: Parts of running text: inside an article, names drop them only for these words.
PROSE = frozenset("p blockquote pre table figure figcaption dl ul ol li em strong i b span code".split())
PLAIN_WORDS = frozenset("ad ads adv advert adverts advertisement advertising adslot adsbygoogle sponsor sponsored promo cookie cookies consent hidden".split())

# A tag ends at the first > outside a quoted value; a quote that does not follow =, or that a < comes
# before the end of, is an ordinary character.
_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*>"
    r"|<(/?)([a-zA-Z][^\s/>]*)((?>=\s*\"[^\"<]*\"|=\s*'[^'<]*'|[^>])*+)>",
    re.S)
_RAW = re.compile(rf"(?:{RAW})\Z", re.I)
_ATTR = re.compile(
    r"(?<![^\s/\"'])(class|id|role|style|hidden|aria-hidden)(?=[\s=>/]|$)\s*(?:=\s*(\"[^\"]*\"|'[^']*'|[^\s>]+))?", re.I)
_NAME = re.compile(r"[a-z]+|\d+")
_OPEN_VALUE = re.compile(r"=\s*[^\s\"'>]+/\Z")


class _Node:
    __slots__ = ("tag", "parent", "parts", "drop", "chars", "tags", "link_chars", "link_tags", "density", "total", "rich")

    def __init__(self, tag, parent, drop):
        self.tag, self.parent, self.drop = tag, parent, drop
        self.parts: list = []
        self.chars = self.tags = self.link_chars = self.link_tags = 0
        self.density = self.total = 0.0
        self.rich = False


def _beside(value: str, words: frozenset) -> bool:
    """Whether a class or id names something beside the article: a drop word that ends a name or stands before furniture."""
    for name in value.split():
        found = _NAME.findall(name)
        for k, w in enumerate(found):
            if w in words and all(x in FURNITURE or x in words or x.isdigit() for x in found[k + 1:]):
                return True
    return False


def _marked(attrs: str, words: frozenset) -> bool:
    """Whether attributes mark an element as hidden or as something beside the article."""
    for name, value in _ATTR.findall(attrs):
        name, value = name.lower(), value.strip("\"'").lower()
        if name == "hidden" or (name == "aria-hidden" and value == "true"):
            return True
        if name == "style":
            if re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value):
                return True
        elif name == "role":
            if value in DROP_ROLES:
                return True
        elif name in ("class", "id") and _beside(value, words):
            return True
    return False


def _parse(page: str) -> tuple[_Node, list[_Node]]:
    root = _Node("#root", None, 0)
    nodes, stack, at, articles, ends = [root], [root], 0, 0, {}

    def leave(k: int) -> None:
        nonlocal articles
        articles -= sum(n.tag in ("article", "main") for n in stack[k:])
        del stack[k:]

    last = page.rfind(">") + 1  # no tag ends behind it
    while m := _TOKEN.search(page, at, last):
        if m.start() > at:
            stack[-1].parts.append(page[at:m.start()])
        at = m.end()
        if not m[2]:
            if m[0].startswith(("<!--", "<![CDATA[")) and not m[0].endswith(("-->", "]]>")):
                at = len(page)  # never closed
            continue
        tag, attrs = m[2].lower(), m[3]
        closed = attrs.endswith("/") and not _OPEN_VALUE.search(attrs)
        if not m[1] and _RAW.match(tag):  # its content is no markup
            if tag not in ends or ends[tag][0] < at:
                end = re.compile(rf"</{tag}(?=[\s/>])[^>]*>", re.I).search(page, at)
                ends[tag] = end.span() if end else (len(page), len(page))
            begin, end = ends[tag]
            if not closed or begin < len(page) and not re.compile(rf"<{tag}(?=[\s/>])", re.I).search(page, at, begin):
                at = end
            continue
        if m[1]:
            if tag == "br":
                stack[-1].parts.append(" ")
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag == tag:
                    leave(k)
                    break
                if tag not in BLOCK and tag not in DROP_TAGS and stack[k].tag in BLOCK:
                    break
            continue
        if tag in CLOSES_P:
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag == "p":
                    leave(k)
                    break
                if stack[k].tag in BLOCK:
                    break
        if tag in ENDS:
            ended, border = ENDS[tag]
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag in border:
                    break
                if stack[k].tag in ended:
                    leave(k)
                    if tag not in ("tr", "td", "th"):
                        break
        words = PLAIN_WORDS if articles and tag in PROSE else DROP_WORDS
        drop = 2 if tag in DROP_TAGS else 1 if tag in WRAPPERS or attrs and tag not in KEEP_TAGS and _marked(attrs, words) else 0
        node = _Node(tag, stack[-1], drop)
        stack[-1].parts.append(node)
        nodes.append(node)
        if tag not in VOID and not closed:
            stack.append(node)
            articles += tag in ("article", "main")
    if at < len(page):
        stack[-1].parts.append(page[at:])
    return root, nodes


def _settle(nodes: list[_Node]) -> None:
    """Decide for marked wrappers: one that holds the article itself stays; a form does too if it holds most paragraphs."""
    paragraphs, held = sum(n.tag == "p" for n in nodes), {}
    for n in reversed(nodes):
        if n.tag in ("article", "main", "h1"):
            n.rich = True
        held[id(n)] = held.get(id(n), 0) + (n.tag == "p")
        n.rich |= n.tag in WRAPPERS and 2 * held[id(n)] > paragraphs
        if n.parent is not None and n.drop != 2:
            n.parent.rich |= n.rich
            held[id(n.parent)] = held.get(id(n.parent), 0) + held[id(n)]
    for n in nodes:
        inside = n.parent is not None and n.parent.drop
        if inside:
            n.drop = 2
        elif n.drop == 1 and n.rich and n.tag != "header":
            n.drop = 0
        elif n.tag == "header":
            up = n.parent
            while up is not None and up.tag not in ("article", "main"):
                up = up.parent
            n.drop = 0 if up is not None and n.rich else 2


def _densities(nodes: list[_Node], body: _Node) -> None:
    for n in reversed(nodes):
        if n.drop:
            continue
        n.chars += sum(len("".join(x.split())) for x in n.parts if isinstance(x, str))
        if n.tag == "a":
            n.link_chars, n.link_tags = n.chars, n.tags + 1
        up = n.parent
        if up is not None:
            up.chars += n.chars
            up.tags += n.tags + 1
            up.link_chars += n.link_chars
            up.link_tags += n.link_tags
    ratio = body.link_chars / max(1, body.chars)
    for n in reversed(nodes):
        if n.drop or not n.chars:
            continue
        c, t, lc, lt = n.chars, max(1, n.tags), n.link_chars, max(1, n.link_tags)
        base = math.log(c / max(1, c - lc) * lc + ratio * c + math.e)
        value = c / max(1, lc) * (t / lt)
        n.density = c / t * (math.log(value) / math.log(base) if value > 1 and base > 1 else 0.0)
        if n.parent is not None:
            n.parent.total += n.density


def _choose(nodes: list[_Node], body: _Node) -> _Node:
    best = body
    for n in nodes:
        if not n.drop and n.total > best.total:
            best = n
    if best.total <= 0:
        best = body
    limit, up, chosen = body.density, best, best
    while up is not None and up is not body:
        if up.tag in ("article", "main") or up.density >= limit:
            chosen = up
        up = up.parent
    return chosen


def _blocks(node: _Node) -> list[str]:
    out: list[list[str]] = [[]]
    todo: list = [node]
    while todo:
        x = todo.pop()
        if x is None:
            out.append([])
        elif isinstance(x, str):
            out[-1].append(x)
        elif x.tag == "br":
            out[-1].append(" ")
        elif not x.drop:
            block = x.tag in BLOCK or x.tag == "#root"
            if block:
                out.append([])
                todo.append(None)
            todo.extend(reversed(x.parts))
    found = []
    for parts in out:
        if parts:
            text = "".join(parts)
            if "&" in text:
                text = _html.unescape(text)
            text = " ".join(text.split())
            if text:
                found.append(text)
    return found


def main_text(page: str | None) -> str:
    """The article of one page, blocks joined by an empty line."""
    if not page:
        return ""
    root, nodes = _parse(page)
    _settle(nodes)
    body = next((n for n in nodes if n.tag == "body" and not n.drop), root)
    _densities(nodes, body)
    return "\n\n".join(_blocks(_choose(nodes, body)))


def extract(pages: DataFrame) -> DataFrame:
    """``(page_id, url, text, n_chars)`` of every row of ``pages(page_id, url, html)``. Map only, no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, len(b), 512):
                part = b.slice(at, 512)
                texts = [main_text(x.as_py()) for x in part.column(2)]
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())],
                    names=["page_id", "url", "text", "n_chars"])

    return pages.select("page_id", "url", "html").mapInArrow(run, "page_id long, url string, text string, n_chars long")
