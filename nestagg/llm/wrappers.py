"""HTML extraction by union-free wrapper inference.

A page is a stream of tokens: opening tags, closing tags and text.  A wrapper is
a union-free regular expression over such streams: a sequence of tokens, text
slots, optional groups and repeated groups, with no alternatives.  It is inferred
from the pages of one host by aligning their streams one after another.  Where
two streams agree, the token stays.  Where they do not, the mismatch becomes an
optional group; neighbours of the same kind become one repeated group; a text
that differs becomes a slot, a text that is the same on every page stays part of
the template.  Alignment of wrappers is again an alignment of streams, so a host
that holds a third of all pages is inferred in parts that are then aligned with
each other; equal skeletons of pages are counted first and aligned once.

What the wrapper says decides what the article is.  Text slots carry the data of
a host and template text does not, so the data region is found from the page
down: as long as one container holds two thirds of the slot text outside links,
it is entered; a repeated group is data and is not entered, so the element around
it is the region.  Text that is template on the host's pages is left out, inside
the region as well (equal wherever it stands, on at least three pages of different
content; headings stay, and a page that has nothing else keeps it).  Tag names
and class words mark what holds no article (menus, headers, footers, side bars,
notices, adverts, forms, scripts, styles, reader comments), and choose among
elements where the slots do not tell: inside, around or beside the data region
an element that names itself the article is taken, unless it holds less than a
third of the slot text the data region has.

Nulls and ties: a null page is empty and gives an empty text; a null url is a
host of its own; repeated rows are repeated pages; an empty table gives an empty
result.  Malformed markup (open paragraphs, unclosed tags, "<" in prose) never
fails: what is not a tag is text.
"""

from __future__ import annotations

import html
import json
import re
import sys
from itertools import accumulate

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .scratch import Scratch

_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<![^>]*>|<\?[^>]*>|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^<>\"']|\"[^\"]*\"|'[^']*')*)/?>|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)([^<>]*)>",
    re.S,
)
_ATTR = re.compile(r"""\b(class|id|role|hidden|aria-hidden|itemprop)\b(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""", re.I)
_RAW = ("script", "style", "textarea", "title", "noscript", "template", "iframe", "xmp", "noembed", "noframes")
_VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
_INLINE = {"a", "abbr", "acronym", "b", "bdi", "bdo", "big", "cite", "code", "data", "del", "dfn", "em", "font", "i", "ins", "kbd", "label", "mark", "q", "rp", "rt", "ruby", "s", "samp", "small", "span", "strike", "strong", "sub", "sup", "time", "tt", "u", "var", "wbr", "img", "nobr"}
#: An opening tag here ends an open tag of the set.
_CLOSES = {
    "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"},
    **{t: {"p"} for t in "address article aside blockquote div dl fieldset footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul figure details".split()},
}
_SCOPE = {"li": {"ul", "ol", "menu"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table", "thead", "tbody", "tfoot"}, "td": {"tr", "table"}, "th": {"tr", "table"}, "option": {"select"}}
#: Tags whose content is never the article.
_DROP = {"head", "script", "style", "noscript", "template", "nav", "footer", "aside", "form", "iframe", "svg", "button", "select", "object", "canvas", "menu", "dialog", "audio", "video", "textarea", "title", "input", "noframes", "noembed", "xmp"}
_CUES = re.compile(
    r"(?:^|[\s_-])(?:ads?|adverts?|advertisements?|advertising|sponsor(?:ed)?|promo(?:tion)?s?|banners?|sidebars?|side|widgets?|menus?|nav(?:bar|igation)?|breadcrumbs?|toc|headers?|masthead|topbar|footers?|bottom|"
    r"cookies?|consent|gdpr|notices?|alerts?|popups?|modals?|overlay|newsletters?|subscribe|subscription|signup|login|comments?|disqus|respond|replies|reactions|reader-comments|share|sharing|social|related|recommended|recommendations|more-stories|tags|pagination|pager|skip|search|toolbar|copyright|legal|disclaimer)(?:$|[\s_-])",
    re.I,
)
_ARTICLE_CUES = re.compile(r"(?:^|[\s_-])(?:article|post|entry|story|main)(?:[\s_-]?(?:body|content|text))?(?:$|[\s_-])|(?:^|[\s_-])content(?:$|[\s_-])", re.I)
_BLANKS = re.compile(r"\s+")
_HEADING = re.compile(r"h[1-6](?:\||$)")
PARTS = 64
SUPPORT = 3
_GENERIC = {"div", "section", "td", "center"}
_PROSE = {"p", "blockquote", "pre", "ul", "ol", "dl"}
#: What may be entered on the way to the data region.
_CONTAINERS = {*_GENERIC, "html", "body", "main", "article", "table", "tbody", "tr"}
#: Bits of a table of common subsequences that are held at once.
HELD_BITS = 1 << 28
#: Bytes of all wrappers up to which every task gets them; beyond, pages meet them in a shuffled join.
BROADCAST_BYTES = 32 << 20


class Node:
    """An element with its children, or a text (tag ``#``)."""

    __slots__ = ("tag", "cue", "kids", "text", "form")

    def __init__(self, tag: str, cue: str = "", text: str = ""):
        self.tag, self.cue, self.text, self.form = tag, cue, text, ""
        self.kids: list[Node] = []


def _cue(attrs: str) -> str:
    """The words of class, id and role; a leading ``!`` marks hidden elements."""
    words, hidden = [], ""
    for m in _ATTR.finditer(attrs or ""):
        name, value = m.group(1).lower(), m.group(2) or m.group(3) or m.group(4) or ""
        if name == "hidden" or (name == "aria-hidden" and value.lower() == "true"):
            hidden = "!"
        elif name in ("class", "id", "role", "itemprop"):
            words.append(value.strip())
    return hidden + re.sub(r"([a-z])([A-Z])", r"\1-\2", re.sub(r"\d+", "", " ".join(words))).lower()


def parse(page: str) -> Node:
    """The page's token stream, nested by its tags; open tags end where HTML ends them."""
    root = Node("#page")
    stack = [root]
    at, n = 0, len(page)

    def text(t):
        if t:
            k = Node("#", text=t)
            stack[-1].kids.append(k)

    while at < n:
        m = _TOKEN.search(page, at)
        if not m:
            text(page[at:])
            break
        text(page[at : m.start()])
        at = m.end()
        whole = m.group()
        if whole.startswith("<!"):
            if whole.startswith("<![CDATA["):
                text(html.escape(whole[9:].removesuffix("]]>"), quote=False))
            continue
        name = (m.group(2) or m.group(5) or "").lower()
        if not name:
            continue
        if m.group(1) or m.group(4):
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == name:
                    del stack[i:]
                    break
                if stack[i].tag in ("table", "article", "main", "body") and name in _INLINE:
                    break
            continue
        ends = _CLOSES.get(name)
        if ends:
            scope = _SCOPE.get(name, {"table", "td", "th", "div", "article", "section", "main", "body", "li", "blockquote"})
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag in ends:
                    del stack[i:]
                    break
                if stack[i].tag in scope:
                    break
        node = Node(name, _cue(m.group(3) or m.group(6)))
        stack[-1].kids.append(node)
        if name in _VOID or whole.endswith("/>"):
            continue
        if name in _RAW:
            end = re.compile(rf"</{re.escape(name)}\s*>", re.I).search(page, at)
            body = page[at : end.start() if end else n]
            if name not in _DROP:
                node.kids.append(Node("#", text=body))
            at = end.end() if end else n
            continue
        stack.append(node)
    _set_forms(root)
    return root


def _set_forms(root: Node) -> None:
    """Tells containers without class words apart by what they hold: links, headings, prose, plain text or other boxes."""
    order, todo = [], [root]
    while todo:
        n = todo.pop()
        order.append(n)
        todo.extend(k for k in n.kids if k.tag != "#")
    size: dict[int, tuple[int, int]] = {}  # characters, and those in links
    for n in reversed(order):
        chars = linked = 0
        for k in n.kids:
            c, x = (len(k.text.strip()), 0) if k.tag == "#" else size.pop(id(k))
            chars, linked = chars + c, linked + x
        size[id(n)] = (chars, chars if n.tag == "a" else linked)
        if n.tag in _GENERIC and not n.cue and chars:
            blocks = [k.tag for k in n.kids if k.tag != "#" and k.tag not in _INLINE]
            n.form = "link" if linked * 2 > chars else "text" if not blocks else "headed" if any(_HEADING.match(t) for t in blocks) else "prose" if any(t in _PROSE for t in blocks) else "box"


# --- wrappers -------------------------------------------------------------
# A wrapper item is [label, pages, repeated, optional, text, items, chars]: label is the tag with its cue or form, or "#";
# pages has the digests of up to SUPPORT different page contents (the smallest ones), so copies of a page count once;
# text is None for a slot and a string for template text, or its digest where it is long; chars sums the text's length.


def _deep() -> None:
    """Pages may nest as deep as they like; Python's own calls take no machine stack."""
    sys.setrecursionlimit(max(sys.getrecursionlimit(), 1 << 22))


def _label(node: Node) -> str:
    return "#" if node.tag == "#" else f"{node.tag}|{node.cue}" if node.cue else f"{node.tag}:{node.form}" if node.form else node.tag


def dump(items: list) -> str:
    """A wrapper as text: its items from first to last, each with its depth."""
    out, todo = [], [(0, x) for x in reversed(items)]
    while todo:
        d, x = todo.pop()
        out.append([d, *x[:5], x[6]])
        todo.extend((d + 1, k) for k in reversed(x[5]))
    return json.dumps(out, ensure_ascii=False, separators=(",", ":"))


def load(text: str) -> list:
    top: list = []
    open_lists = [top]
    for d, label, pages, rep, opt, t, chars in json.loads(text):
        item = [label, pages, rep, opt, t, [], chars]
        del open_lists[d + 1 :]
        open_lists[d].append(item)
        open_lists.append(item[5])
    return top


def _flat(kids: list[Node]) -> list[Node]:
    """Children without inline markup: its texts join their block."""
    out: list[Node] = []
    for k in kids:
        if k.tag in _INLINE and k.tag != "a":
            out += _flat(k.kids)
        else:
            out.append(k)
    return out


def _as_template(text: str) -> str:
    t = _BLANKS.sub(" ", text).strip()
    return t if len(t) <= 200 else f"\0{len(t)}:{xxhash.xxh64_hexdigest(t)}"


def _content(node: Node) -> int:
    """A digest of the texts that no word list drops."""
    texts: list[str] = []

    def walk(n: Node, in_article: bool):
        for k in n.kids:
            if k.tag == "#":
                texts.append(k.text)
            elif not _dropped(k.tag, k.cue, in_article):
                walk(k, in_article or k.tag in ("article", "main"))

    walk(node, False)
    return xxhash.xxh64_intdigest(_BLANKS.sub(" ", " ".join(texts)).strip()) >> 12


def skeleton(node: Node, page: int | None = None) -> list:
    """The wrapper of one element alone; neighbours of one label fold into a repeated group."""
    if page is None:
        _deep()
        page = _content(node)
    items: list[list] = []
    for k in _flat(node.kids):
        if k.tag == "#":
            t = _as_template(k.text)
            if not t:
                continue
            one = ["#", [page], False, False, t, [], len(k.text.strip())]
        else:
            one = [_label(k), [page], False, False, None, skeleton(k, page), 0]
        if items and items[-1][0] == one[0]:
            items[-1] = _join(items[-1], one, repeat=True)
        else:
            items.append(one)
    # a unit of two neighbours that repeats becomes one group as well
    return _fold_pairs(items)


def _fold_pairs(items: list) -> list:
    i = 0
    while i + 3 < len(items):
        if items[i][0] == items[i + 2][0] and items[i + 1][0] == items[i + 3][0]:
            a, b = _join(items[i], items[i + 2], repeat=True), _join(items[i + 1], items[i + 3], repeat=True)
            items[i : i + 4] = [a, b]
        else:
            i += 1
    return items


def _join(a: list, b: list, *, repeat: bool = False) -> list:
    """One item that matches both; ``repeat`` where they are neighbours."""
    pages = sorted({*a[1], *b[1]})[:SUPPORT]
    return [a[0], pages, a[2] or b[2] or repeat, a[3] or b[3], a[4] if a[4] == b[4] else None, align(a[5], b[5]), a[6] + b[6]]


def _common_row(a: list, b: list) -> int:
    """Bit j is 0 where the longest common subsequence of ``a`` and b[: j + 1] is longer than that of b[:j]."""
    full = (1 << len(b)) - 1
    where: dict = {}
    for j, x in enumerate(b):
        where[x] = where.get(x, 0) | 1 << j
    v = full
    for x in a:
        u = v & where.get(x, 0)
        v = (v + u | v - u) & full
    return v


def common(a: list, b: list) -> list[tuple[int, int]]:
    """Index pairs of a longest common subsequence, in order.  Rows of the table are whole numbers, a bit for each
    element, so a thousand times ten thousand elements take milliseconds; a table beyond ``HELD_BITS`` is cut in half."""
    lo, n, m = 0, len(a), len(b)
    while lo < min(n, m) and a[lo] == b[lo]:
        lo += 1
    while n > lo and m > lo and a[n - 1] == b[m - 1]:
        n, m = n - 1, m - 1
    head, tail = [(i, i) for i in range(lo)], [(n + i, m + i) for i in range(len(a) - n)]
    a, b = a[lo:n], b[lo:m]
    n, m = len(a), len(b)
    middle: list[tuple[int, int]] = []
    if n and m and n * m > HELD_BITS and n > 1:
        half = n // 2
        ones = lambda v: list(accumulate((1 - int(c) for c in reversed(f"{v:0{m}b}")), initial=0))
        left, right = ones(_common_row(a[:half], b)), ones(_common_row(a[half:][::-1], b[::-1]))
        cut = max(range(m + 1), key=lambda j: left[j] + right[m - j])
        middle = [*common(a[:half], b[:cut]), *((half + i, cut + j) for i, j in common(a[half:], b[cut:]))]
    elif n and m:
        full, where, rows = (1 << m) - 1, {}, []
        for j, x in enumerate(b):
            where[x] = where.get(x, 0) | 1 << j
        v = full
        for x in a:
            u = v & where.get(x, 0)
            v = (v + u | v - u) & full
            rows.append(v)
        i, j = n, m
        while i and j:
            if a[i - 1] == b[j - 1]:
                i, j = i - 1, j - 1
                middle.append((i, j))
            elif rows[i - 1] >> (j - 1) & 1:
                j -= 1
            else:
                i -= 1
        middle.reverse()
    return [*head, *((lo + i, lo + j) for i, j in middle), *tail]


def _maybe(x: list) -> list:
    return [*x[:3], True, *x[4:]]


def align(a: list, b: list) -> list:
    """One sequence of items that both sequences match: common items in order, the rest optional."""
    out, i, j = [], 0, 0
    for x, y in [*common([x[0] for x in a], [y[0] for y in b]), (len(a), len(b))]:
        out += [_maybe(k) for k in a[i:x]]
        out += [_maybe(k) for k in b[j:y]]
        if x < len(a):
            out.append(_join(a[x], b[y]))
        i, j = x + 1, y + 1
    folded: list[list] = []
    for x in out:
        if folded and folded[-1][0] == x[0]:
            folded[-1] = _join(folded[-1], x, repeat=True)
        else:
            folded.append(x)
    return folded


def merge(wrappers: list[str]) -> str | None:
    """Align wrappers (as ``dump`` writes them, or nested lists in JSON) one after another, in a fixed order."""
    _deep()
    now = None
    for w in sorted(wrappers):
        now = _loaded(w) if now is None else align(now, _loaded(w))
    return None if now is None else json.dumps(now, ensure_ascii=False, separators=(",", ":"))


def _loaded(text: str) -> list:
    got = json.loads(text)
    return load(text) if got and isinstance(got[0][0], int) else got


def expression(items: list) -> str:
    """A readable form: tags, ``TEXT`` slots, ``(...)?`` optional and ``(...)+`` repeated groups."""
    out = []
    for label, _, rep, opt, text, inner, *_ in items:
        s = (json.dumps(text, ensure_ascii=False) if text is not None else "TEXT") if label == "#" else f"<{label}>{expression(inner)}</>"
        out.append(f"({s})*" if rep and opt else f"({s})+" if rep else f"({s})?" if opt else s)
    return "".join(out)


# --- extraction -----------------------------------------------------------


def _dropped(tag: str, cue: str, in_article: bool) -> bool:
    if tag in _DROP or cue.startswith("!"):
        return True
    if tag == "header" and not in_article:
        return True
    if not cue or tag in ("html", "body", "main", "article"):
        return False
    if _ARTICLE_CUES.search(cue) and not _CUES.search(_ARTICLE_CUES.sub(" ", cue)):
        return False
    return bool(_CUES.search(cue))


#: What may hold the article, best first: an article element, a main element, an element whose class says so.
_REGION_KINDS = (
    lambda tag, cue: tag == "article" or "articlebody" in cue.replace("-", ""),
    lambda tag, cue: tag == "main" or cue == "main",
    lambda tag, cue: bool(cue) and bool(_ARTICLE_CUES.search(cue)),
)


class Spot:
    """What a wrapper says about the elements at one path of labels."""

    __slots__ = ("label", "keep", "kind", "template", "kids", "slots", "repeated", "data", "up")

    def __init__(self, label: str, keep: bool, kind: int | None, up: Spot | None):
        self.label, self.keep, self.kind, self.up = label, keep, kind, up
        self.template: str | None = None
        self.kids: dict[str, Spot] = {}
        self.slots = 0  # characters of text slots in it, outside links
        self.repeated = self.data = False


class Plan:
    """A wrapper made ready for extraction: which elements stay, which may hold the article, and its data region."""

    def __init__(self, items: list):
        _deep()
        self.root = Spot("", True, None, None)
        self._read(items, self.root, False, False)
        self.data = self._data_region()
        if self.data is not None:
            self.data.data = True

    @property
    def keep(self) -> dict[tuple, bool]:
        """Every path of labels that the wrapper has, and whether its elements stay."""
        out, todo = {}, [((), self.root)]
        while todo:
            path, here = todo.pop()
            for label, k in here.kids.items():
                out[(*path, label)] = k.keep
                todo.append(((*path, label), k))
        return out

    def _read(self, items: list, here: Spot, in_article: bool, linked: bool) -> int:
        slots = 0
        for label, pages, rep, _opt, text, inner, chars in items:
            if label == "#":
                constant = text is not None and len(pages) >= SUPPORT
                if constant and not _HEADING.match(here.label):
                    here.template = text
                if not constant and not linked:
                    slots += chars
                continue
            tag, _, cue = label.partition("|")
            tag = tag.partition(":")[0]
            at = here.kids.get(label)
            if at is None:
                kind = next((k for k, is_kind in enumerate(_REGION_KINDS) if is_kind(tag, cue)), None)
                at = here.kids[label] = Spot(label, not _dropped(tag, cue, in_article), kind, here)
            at.repeated |= rep
            if at.keep:
                slots += self._read(inner, at, in_article or at.kind in (0, 1), linked or tag == "a")
        here.slots += slots
        return slots

    def _data_region(self) -> Spot | None:
        here = self.root
        while here.kids and here.kind not in (0, 1):
            best = max(here.kids.values(), key=lambda k: k.slots)
            if best.repeated or best.slots * 3 < here.slots * 2 or not best.slots or re.split(r"[|:]", best.label)[0] not in _CONTAINERS:
                break
            here = best
        return None if here.up is None or re.split(r"[|:]", here.label)[0] in ("html", "body") else here


def _step(here: Spot | None, node: Node) -> Spot | None:
    if node.tag in _INLINE and node.tag != "a":  # inline marks are no part of a wrapper
        return here
    return here.kids.get(_label(node)) if here is not None else None


def _kept(here: Spot | None, node: Node, in_article: bool) -> bool:
    """``here`` is the node's own spot, or None where the wrapper does not have it."""
    if node.tag in _INLINE and node.tag != "a":
        return not _dropped(node.tag, node.cue, in_article)
    return here.keep if here is not None else in_article and not _dropped(node.tag, node.cue, True)


def _size(node: Node, here: Spot | None) -> int:
    total, todo = 0, [(node, here)]
    while todo:
        n, at = todo.pop()
        for k in n.kids:
            if k.tag == "#":
                total += len(k.text.strip())
            elif _kept(_step(at, k), k, True):
                todo.append((k, _step(at, k)))
    return total


def main_regions(root: Node, plan: Plan) -> list[tuple[Node, Spot | None]]:
    """The elements that hold the article, outermost ones in page order, with their headings: those right before one
    among its siblings, and those of a main or content element around one.

    Elements of the best kind the words name that the page fills are the article, unless the wrapper's data region is
    apart from them and has three times their slots; without such elements, the data region is."""
    found: list[tuple[int, Node, Spot, tuple]] = []
    headings: list[tuple[Node, Spot | None, tuple]] = []
    order: dict[int, int] = {}
    near: dict[int, list] = {}
    data: list[tuple[int, Node, Spot, tuple]] = []

    def walk(node: Node, here: Spot | None, above: int, around: tuple):
        before: list[tuple[Node, Spot | None]] = []
        for k in node.kids:
            if k.tag == "#":
                if k.text.strip():
                    before.clear()
                continue
            at = _step(here, k)
            if not _kept(at, k, False):
                continue
            if _HEADING.match(k.tag):
                before.append((k, at))
                headings.append((k, at, around))
                order[id(k)] = len(order)
                continue
            kind = at.kind if at is not None else None
            inner, marked = around, False
            if at is not None and (at.data or kind is not None and kind < above) and _size(k, at):
                order[id(k)] = len(order)
                near[id(k)] = [*before]
                if at.data and k.tag not in _INLINE:
                    data.append((len(_REGION_KINDS), k, at, around))
                if kind is not None and kind < above:
                    found.append((kind, k, at, around))
                    marked = True
                inner = (*around, id(k)) if marked else around
            before.clear()
            walk(k, at, above if kind is None else min(kind, above), inner)

    walk(root, plan.root, len(_REGION_KINDS), ())
    best = min((f[0] for f in found), default=None)
    chosen = [f for f in found if f[0] == best]
    if data and (not chosen or _apart(chosen, plan.data) and 3 * sum(x.slots for x in {id(f[2]): f[2] for f in chosen}.values()) < plan.data.slots):
        chosen = data
    if not chosen:
        return []
    inside = {id(f[1]) for f in chosen}
    holders = {x for f in chosen for x in f[3]}
    out = {id(f[1]): (f[1], f[2]) for f in chosen}
    out |= {id(h): (h, at) for f in chosen for h, at in near[id(f[1])]}
    out |= {id(h): (h, at) for h, at, around in headings if holders.intersection(around) and not inside.intersection(around)}
    return [out[x] for x in sorted(out, key=order.__getitem__)]


def _apart(chosen: list, data: Spot) -> bool:
    """Whether no chosen element lies around the data region or in it."""

    def above(x: Spot | None) -> set[int]:
        got = set()
        while x is not None:
            got.add(id(x))
            x = x.up
        return got

    over = above(data)
    return all(id(f[2]) not in over and id(data) not in above(f[2]) for f in chosen)


def _blocks(node: Node, path: Spot | None, in_article: bool, with_template: bool = True) -> list[str]:
    """Texts of the kept blocks under ``node`` in page order, ``with_template`` less those that the host repeats."""
    out: list[str] = []
    line: list[str] = []

    def close():
        t = _BLANKS.sub(" ", html.unescape("".join(line))).strip()
        line.clear()
        if t:
            out.append(t)

    def walk(n: Node, here: Spot | None):
        for k in n.kids:
            if k.tag == "#":
                if with_template and here is not None and here.template is not None and here.template == _as_template(k.text):
                    continue  # template text of the host
                line.append(k.text)
                continue
            at = _step(here, k)
            if k.tag == "br":
                line.append(" ")
            elif not _kept(at, k, in_article):
                if k.tag not in _INLINE:
                    close()
            elif k.tag in _INLINE:
                walk(k, at)
            else:
                close()
                walk(k, at)
                close()

    walk(node, path)
    close()
    return out


def extract(page: str | None, wrapper: list | None = None, plan: Plan | None = None) -> str:
    """The main text of one page along its host's wrapper (or its own, where it is the host's only page)."""
    _deep()
    root = parse(page or "")
    plan = plan or Plan(wrapper if wrapper is not None else skeleton(root))
    regions = main_regions(root, plan)
    if regions:
        for with_template in (True, False):
            blocks = [t for node, at in regions for t in _blocks(node, at, True, with_template)]
            if blocks:
                break
        return "\n\n".join(blocks)
    return "\n\n".join(_without_link_ends(root, _blocks(root, plan.root, False) or _blocks(root, plan.root, False, False), plan))


def _without_link_ends(root: Node, blocks: list[str], plan: Plan) -> list[str]:
    """No region at all: leave out leading and trailing blocks that are nothing but links."""
    if len(blocks) < 3:
        return blocks
    links: set[str] = set()

    def walk(n, here):
        for k in n.kids:
            if k.tag == "a":
                links.update(_blocks(k, _step(here, k), True))
            elif k.tag != "#":
                walk(k, _step(here, k))

    walk(root, plan.root)
    a, b = 0, len(blocks)
    while a < b and blocks[a] in links:
        a += 1
    while b > a and blocks[b - 1] in links:
        b -= 1
    return blocks[a:b] or blocks


def host_of(url):
    return F.lower(F.coalesce(F.regexp_extract(F.coalesce(url.cast("string"), F.lit("")), r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/@?#]*@)?([^/?#:]*)", 1), F.lit("")))


def infer_wrappers(pages: DataFrame, *, url_col: str = "url", html_col: str = "html", parts: int = PARTS) -> DataFrame:
    """(host, wrapper): one wrapper for each host, inferred from all its pages."""

    def outline(batches):
        _deep()
        for b in batches:
            seen: dict[tuple, list] = {}
            for h, p in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                items = skeleton(parse(p or ""))
                shape = (h, _shape(items))
                seen[shape] = items if shape not in seen else align(seen[shape], items)
            # one task's pages of a host are aligned here, before anything is shuffled
            by_host: dict[str, list] = {}
            for (h, _), items in seen.items():
                by_host[h] = items if h not in by_host else align(by_host[h], items)
            yield pa.RecordBatch.from_arrays(
                [pa.array(list(by_host), pa.string()), pa.array([dump(x) for x in by_host.values()], pa.string())], names=["host", "wrapper"]
            )

    def combine(batches):
        _deep()
        held_host, held = None, None
        for b in batches:
            for h, w in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                if held is not None and h != held_host:
                    yield pa.RecordBatch.from_arrays([pa.array([held_host], pa.string()), pa.array([dump(held)], pa.string())], names=["host", "wrapper"])
                    held = None
                held_host, held = h, load(w) if held is None else align(held, load(w))
        if held is not None:
            yield pa.RecordBatch.from_arrays([pa.array([held_host], pa.string()), pa.array([dump(held)], pa.string())], names=["host", "wrapper"])

    rows = pages.select(host_of(F.col(url_col)).alias("host"), F.col(html_col).cast("string").alias("html"))
    partial = rows.mapInArrow(outline, "host string, wrapper string")
    # parts of a host first, then the parts with each other
    dealt = partial.withColumn("part", F.pmod(F.xxhash64("wrapper"), F.lit(parts)))
    dealt = dealt.repartition("host", "part").sortWithinPartitions("host", "wrapper").select("host", "wrapper")
    some = dealt.mapInArrow(combine, "host string, wrapper string")
    return some.repartition("host").sortWithinPartitions("host", "wrapper").mapInArrow(combine, "host string, wrapper string")


def _shape(items: list) -> str:
    return "".join(f"{x[0]}{'+' if x[2] else ''}({_shape(x[5])})" for x in items)


def extract_pages(pages: DataFrame, *, url_col: str = "url", html_col: str = "html", broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """``pages`` with its main text in column ``text`` and its code points in ``n_chars``.

    The wrappers are written once and measured: where they fit, the pages are not shuffled at all."""
    wrappers = Scratch(pages.sparkSession).keep(infer_wrappers(pages, url_col=url_col, html_col=html_col), "wrappers")
    held = wrappers.agg(F.sum(F.octet_length("host") + F.octet_length("wrapper"))).first()[0] or 0
    wrappers = wrappers.hint("broadcast" if held <= broadcast_bytes else "merge")
    names = [c for c in pages.columns if c not in (html_col, "text", "n_chars")]
    rows = pages.withColumn("__host", host_of(F.col(url_col)))
    rows = rows.join(wrappers.select(F.col("host").alias("__host"), F.col("wrapper").alias("__wrapper")), "__host", "left")
    rows = rows.select(*names, F.col(html_col).cast("string").alias("__html"), "__wrapper")
    k = len(names)
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields[:k]) + ", text string, n_chars long"

    def run(batches):
        known: dict[str, Plan] = {}
        for b in batches:
            texts = []
            for p, w in zip(b.column(k).to_pylist(), b.column(k + 1), strict=True):
                w = w.as_py()
                if w is not None and w not in known:
                    if len(known) > 500:
                        known.clear()
                    known[w] = Plan(load(w))
                texts.append(extract(p, plan=known.get(w)))
            yield pa.RecordBatch.from_arrays([*b.columns[:k], pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=[*names, "text", "n_chars"])

    return rows.mapInArrow(run, schema)


def op2_wrappers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Contract query: the main text of all ``pages``."""
    return extract_pages(spark.read.parquet(f"{sf_dir}/pages.parquet")).select("page_id", "url", "text", "n_chars")


