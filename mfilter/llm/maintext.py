"""HTML extraction by tree scoring.

A page becomes a tree; parts that are never main text (scripts, forms, menus, notices, adverts, comments and the like)
are cut off; each paragraph passes points for its length and commas to its ancestors, halved and less with distance and
discounted by link density; the best container and those of its siblings that score well are the main text.

Defined cases: null or empty html, and pages without text, give the empty string; unclosed and stray tags, cut pages and
pages of any length are read whole; of equal scores the container that comes first stays; repeated rows are read each;
an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import html as entities
import re

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from . import common

#: Element names by role.
RAW = frozenset(("script", "style", "noscript", "template", "svg", "math", "textarea", "select", "iframe", "object", "canvas", "video", "audio", "xmp", "noembed", "noframes"))
DROPPED = RAW | frozenset(("head", "nav", "footer", "header", "aside", "form", "button", "input", "label", "fieldset", "dialog", "menu", "option", "datalist"))
VOID = frozenset(("br", "hr", "img", "input", "meta", "link", "area", "base", "col", "embed", "source", "track", "wbr", "param"))
INLINE = frozenset(("a", "abbr", "acronym", "b", "bdi", "bdo", "big", "cite", "code", "data", "del", "dfn", "em", "font", "i", "ins", "kbd", "mark", "q", "rp", "rt", "ruby", "s", "samp", "small", "span", "strike", "strong", "sub", "sup", "time", "tt", "u", "var", "wbr", "img", "center"))
HEADINGS = frozenset(("h1", "h2", "h3", "h4", "h5", "h6"))
#: A start of the key's kind ends an open element of the named kinds.
CLOSES = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",), "tbody": ("tr", "td", "th", "thead", "tbody"), "tfoot": ("tr", "td", "th", "tbody")}
#: An end tag or an implied end does not reach beyond these.
SCOPES = frozenset(("html", "body", "table", "article", "main", "section", "div", "ul", "ol", "dl", "blockquote", "nav", "aside", "footer", "header", "form"))
ROLES = frozenset(("navigation", "banner", "contentinfo", "complementary", "search", "form", "dialog", "alert", "alertdialog", "menu", "menubar", "toolbar", "note"))
#: Words of class and id names that mark what is not main text, and what is.
OUT_WORDS = frozenset(("ad", "ads", "adv", "advert", "adverts", "advertisement", "adsense", "adbox", "sponsor", "sponsored", "promo", "promotion", "banner", "cookie", "cookies", "consent", "gdpr", "notice", "notices", "notification", "alert", "nav", "navbar", "navigation", "menu", "breadcrumb", "breadcrumbs", "sidebar", "footer", "header", "masthead", "topbar", "comment", "comments", "commentlist", "disqus", "reply", "replies", "respond", "share", "sharing", "social", "related", "recommended", "recommendations", "subscribe", "subscription", "newsletter", "popup", "modal", "overlay", "widget", "widgets", "pagination", "pager", "login", "signup", "register", "form", "copyright", "legal", "hidden", "toolbar", "tags", "skip", "outbrain", "taboola"))
IN_WORDS = frozenset(("article", "content", "main", "body", "entry", "post", "text", "story", "page", "column"))
BASE = {"article": 25.0, "main": 25.0, "div": 5.0, "section": 3.0, "pre": 3.0, "td": 3.0, "blockquote": 3.0, "ul": -3.0, "ol": -3.0, "dl": -3.0, "address": -3.0, "h1": -5.0, "h2": -5.0, "h3": -5.0, "h4": -5.0, "th": -5.0}
#: Commas of the scripts in use.
COMMAS = re.compile("[,\u060c\u1363\u3001\ufe50\uff0c]")
#: Method parameters: characters for a point, most points for length, share of the best score that a sibling needs,
#: link density above which a sibling, or a list outside a container, is menu.
CHARS_A_POINT = 100
LENGTH_POINTS = 3
SIBLING_SHARE = 0.2
LINKY = 0.5

# A quoted value is one that a blank, a slash or the tag's end follows; a quote of any other kind is a plain character,
# so that a tag whose quotes do not balance still ends at its next ">".
_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^>=]+|=\s*\"[^\"]*\"(?=[\s/>])|=\s*'[^']*'(?=[\s/>])|=)*)(?:>|\Z)", re.S)
_ATTR = re.compile(r"(class|id|role|hidden|aria-hidden|style)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>\"']+)))?(?=[\s/]|\Z)", re.I)
_NAME_WORDS = re.compile(r"[a-z]+|[A-Z][a-z]*|[A-Z]+")


class Node:
    __slots__ = ("tag", "parent", "kids", "attrs", "chars", "links", "score", "own", "keep", "order")

    def __init__(self, tag: str, parent, attrs: str = ""):
        self.tag, self.parent, self.attrs = tag, parent, attrs
        self.kids: list = []  # nodes and strings
        self.chars = self.links = 0
        self.score, self.own, self.keep = None, 0, True


def parse(page: str) -> Node:
    """A tree by the usual implied ends: a block start ends a paragraph, an item ends the item before it."""
    root = Node("#root", None)
    at, pos, end = root, 0, len(page)
    while pos < end:
        m = _TOKEN.search(page, pos)
        if m is None:
            at.kids.append(page[pos:])
            break
        if m.start() > pos:
            at.kids.append(page[pos : m.start()])
        pos = m.end()
        if m[2] is None:
            continue
        tag = m[2].lower()
        if m[1]:
            node = at
            while node is not root and node.tag != tag:
                if node.tag in SCOPES and (tag in INLINE or tag in ("p", "li", "td", "th", "tr", "dt", "dd") or tag in HEADINGS):
                    node = root
                    break
                node = node.parent
            if node is not root:
                at = node.parent
            continue
        if tag not in INLINE and tag != "br":
            node = at
            while node is not root and node.tag not in SCOPES and node.tag != "p":
                node = node.parent
            if node.tag == "p":
                at = node.parent
        if tag in CLOSES:
            node = at
            while node is not root and node.tag not in SCOPES and node.tag not in CLOSES[tag]:
                node = node.parent
            while node.tag in CLOSES[tag]:
                at = node = node.parent
        node = Node(tag, at, m[3])
        at.kids.append(node)
        if tag in VOID or m[3].endswith("/") and tag not in SCOPES and tag != "p":
            continue
        if tag in RAW:
            close = re.compile(f"</{re.escape(tag)}\\s*>", re.I).search(page, pos)
            pos = close.end() if close else end
            continue
        at = node
    return root


def _marked(attrs: str) -> tuple[bool, bool]:
    """Whether the element's attributes say that it is not main text, and that it may be."""
    out = good = False
    for m in _ATTR.finditer(attrs):
        name, value = m[1].lower(), m[2] or m[3] or m[4] or ""
        if name == "hidden" or name == "aria-hidden" and value.lower() == "true":
            out = True
        elif name == "style":
            out |= bool(re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.I))
        elif name == "role":
            out |= value.lower() in ROLES
            good |= value.lower() in ("main", "article")
        elif name in ("class", "id"):
            for token in value.split():
                words = [w.lower() for w in _NAME_WORDS.findall(token)]
                if words and words[0] not in ("has", "with", "no", "without", "is", "js"):
                    out |= any(w in OUT_WORDS for w in words)
                    good |= any(w in IN_WORDS for w in words)
    return out, good


def _prune(node: Node, inside: bool) -> bool:
    """Marks what is cut off; returns whether an article or main element stands in the node."""
    holds = False
    tag = node.tag
    out, good = _marked(node.attrs) if node.attrs else (False, False)
    core = tag in ("article", "main") or "role" in node.attrs and good
    for kid in node.kids:
        if isinstance(kid, Node):
            holds |= _prune(kid, inside or core)
    cut = tag in DROPPED or out and tag not in ("html", "body", "main")
    if cut and (holds and tag not in DROPPED - {"form"} or core and not out):
        cut = False
    node.keep = not cut
    node.own = 5 if good else 0
    return not cut and (holds or core)


def _measure(node: Node, in_link: bool) -> None:
    in_link = in_link or node.tag == "a"
    chars = links = 0
    for kid in node.kids:
        if isinstance(kid, str):
            n = len(kid.strip())
            chars += n
            links += n if in_link else 0
        elif kid.keep:
            _measure(kid, in_link)
            chars += kid.chars
            links += kid.links
    node.chars, node.links = chars, links


def _density(node: Node) -> float:
    return node.links / node.chars if node.chars else 0.0


def _plain(node: Node) -> str:
    return "".join(k if isinstance(k, str) else _plain(k) for k in node.kids if isinstance(k, str) or k.keep)


def _paragraphs(node: Node, found: list) -> None:
    """Elements that pass points: those of which a direct or inline kid is text."""
    direct = 0
    for kid in node.kids:
        if isinstance(kid, str):
            direct += len(kid.strip())
        elif kid.keep:
            if kid.tag in INLINE:
                direct += kid.chars - kid.links
            _paragraphs(kid, found)
    if direct and node.tag not in INLINE and node.tag not in HEADINGS and node.tag not in ("#root", "html", "body", "li", "title"):
        found.append((node, direct))


def main_nodes(root: Node) -> list[Node]:
    """The best container and its siblings that belong to the main text, in page order."""
    found: list[tuple[Node, int]] = []
    _paragraphs(root, found)
    scored: list[Node] = []
    for node, direct in found:
        text = _plain(node) if node.tag in ("p", "pre", "blockquote", "td") else "".join(k for k in node.kids if isinstance(k, str))
        points = 1 + len(COMMAS.findall(text)) + min(direct / CHARS_A_POINT, LENGTH_POINTS)
        up, level = (node.parent, 0) if node.tag in ("p", "pre", "blockquote") else (node, 0)
        while up is not None and up.tag != "#root" and level < 5:
            if up.tag not in INLINE:
                if up.score is None:
                    up.score = BASE.get(up.tag, 0.0) + up.own
                    scored.append(up)
                up.score += points / (1 if level == 0 else 2 if level == 1 else 3 * level)
                level += 1
            up = up.parent
    if not scored:
        return [root]
    final = {id(n): n.score * (1 - _density(n)) for n in scored}
    best = max(scored, key=lambda n: final[id(n)])
    if best.parent is None or best.tag in ("article", "main", "body", "html"):
        return [best]
    need, out = max(10.0, SIBLING_SHARE * final[id(best)]), []
    for kid in best.parent.kids:
        if isinstance(kid, str) or not kid.keep:
            continue
        linky = _density(kid)
        fits = kid is best or final.get(id(kid), 0.0) >= need and linky < LINKY or kid.tag in ("h1", "h2") and linky < LINKY
        if not fits and kid.tag in ("p", "pre", "blockquote"):
            fits = kid.chars > 80 and linky < 0.25 or kid.chars and not kid.links
        if fits:
            out.append(kid)
    return out


def blocks(nodes: list[Node]) -> list[str]:
    """The text of the nodes by blocks. Lists and tables of links are menus where no container was found, so that a node is
    the page itself; inside a container they belong to the text."""
    out: list[str] = []
    parts: list[str] = []

    def flush() -> None:
        text = " ".join(entities.unescape("".join(parts)).split())
        parts.clear()
        if text:
            out.append(text)

    # An explicit stack, as unclosed tags can nest deeper than Python calls may.
    stack: list = [(n, False) for n in reversed(nodes)]
    whole = any(n.tag in ("#root", "html", "body") for n in nodes)
    while stack:
        item, done = stack.pop()
        if isinstance(item, str):
            parts.append(item)
            continue
        if done:
            flush()
            continue
        if not item.keep or whole and item.tag in ("ul", "ol", "dl", "table") and item.links > LINKY * item.chars:
            continue
        if item.tag in ("br", "hr", "wbr"):
            parts.append(" " if item.tag != "wbr" else "")
            continue
        if item.tag not in INLINE:
            flush()
            stack.append((item, True))
        stack.extend((k, False) for k in reversed(item.kids))
    flush()
    return out


DEEPEST = 400


def _deep(root: Node) -> bool:
    level, depth = [root], 0
    while level and depth <= DEEPEST:
        level = [k for n in level for k in n.kids if isinstance(k, Node)]
        depth += 1
    return bool(level)


def _flatten(root: Node) -> None:
    """Lift what is nested beyond the depth that recursion can take to that depth, in page order."""
    level = [root]
    for _ in range(DEEPEST - 1):
        level = [k for n in level for k in n.kids if isinstance(k, Node)]
    for top in level:
        flat, stack = [], list(reversed(top.kids))
        while stack:
            k = stack.pop()
            if isinstance(k, Node):
                flat.append(k)
                stack.extend(reversed(k.kids))
                k.kids, k.parent = [], top
            else:
                flat.append(k)
        top.kids = flat


def extract(page: str | None) -> str:
    if not page:
        return ""
    root = parse(page)
    if _deep(root):
        _flatten(root)
    _prune(root, False)
    root.keep = True
    _measure(root, False)
    return "\n\n".join(blocks(main_nodes(root)))


def extract_pages(pages: DataFrame) -> DataFrame:
    """pages: page_id, url, html. Returns page_id, url, text, n_chars (code points)."""

    def run(batches):
        for batch in common.slices(batches):
            texts = [extract(h.as_py()) for h in batch.column(2)]
            sizes = pa.array([len(t) for t in texts], pa.int64())
            yield pa.record_batch([batch.column(0), batch.column(1), pa.array(texts, pa.string()), sizes], ["page_id", "url", "text", "n_chars"])

    kind = pages.schema["page_id"].dataType.simpleString()
    return pages.select("page_id", "url", "html").mapInArrow(run, f"page_id {kind}, url string, text string, n_chars long")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_pages(common.table(spark, sf_dir, "pages"))
