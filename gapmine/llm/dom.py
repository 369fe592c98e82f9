"""A tolerant HTML reader: flat node arrays with what block classification needs."""

from __future__ import annotations

import html as _html
import re
from collections import Counter
from dataclasses import dataclass, field

VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title iframe noframes xmp".split())
BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset "
    "h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead title tr ul".split()
)
#: A start tag of the key ends an open element of these kinds, unless one of the walls is open in between.
_ENDS = {
    "li": (frozenset({"li"}), frozenset({"ul", "ol", "menu"})),
    "dt": (frozenset({"dt", "dd"}), frozenset({"dl"})),
    "dd": (frozenset({"dt", "dd"}), frozenset({"dl"})),
    "tr": (frozenset({"tr"}), frozenset({"table"})),
    "td": (frozenset({"td", "th"}), frozenset({"tr", "table"})),
    "th": (frozenset({"td", "th"}), frozenset({"tr", "table"})),
    "option": (frozenset({"option"}), frozenset({"select", "datalist"})),
}
#: Start tags that may stand in the head; any other ends it.
_IN_HEAD = frozenset("base basefont bgsound link meta noframes noscript script style template title head html".split())
_CLOSES_P = BLOCK - {"body", "head", "html", "td", "th", "tr", "tbody", "thead", "tfoot", "caption", "option", "legend", "title"}
_P_WALLS = frozenset({"button", "table", "td", "th", "object", "caption", "html"})
#: Attributes of a tag, up to its end. Quotes count only where a value begins; nothing is tried twice, so that a tag without an end costs one pass.
_INSIDE = r"""(?:[\s/]++|[^\s/>][^\s/>=]*+(?:\s*+=\s*+(?:"[^"]*+"|'[^']*+'|[^\s>"'][^\s>]*+|(?=>)))?+)*+"""
_TOKEN = re.compile(rf"<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*+)({_INSIDE})>|<[!?][^>]*+(?:>|\Z)|</[^>]*+(?:>|\Z)", re.S)
_REST = re.compile(r"<[!?/]")
_ATTRIBUTE = re.compile(r"([^\s=\"'/>]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
_WORDS = re.compile(r"[a-z]+")

#: Attribute words by what they speak for.
LEXICON = {
    "content": "article body content entry main page post story text news prose reader paragraph copy",
    "menu": "menu nav navbar navigation breadcrumb breadcrumbs tabs toolbar topbar pagination pager skip toc links",
    "head": "header masthead banner hero logo brand branding top",
    "foot": "footer bottom copyright legal colophon imprint credits",
    "side": "sidebar aside side rail widget related recommended trending popular tags archive more teaser",
    "advert": "ad ads advert advertisement adsense sponsor sponsored promo promotion outbrain taboola dfp commercial",
    "notice": "notice cookie cookies consent gdpr alert warning message modal popup overlay toast paywall disclaimer",
    "form": "form search login signup subscribe subscription newsletter register captcha contact input",
    "comment": "comment comments reply replies respond discussion disqus reactions thread feedback",
    "share": "share sharing social follow facebook twitter print email buttons",
}
GROUPS = tuple(LEXICON)
_GROUP_OF = {word: k for k, name in enumerate(GROUPS) for word in LEXICON[name].split()}


@dataclass
class Page:
    """Parallel lists over the elements, in document order; segments are (element, block, text)."""

    tag: list[str] = field(default_factory=lambda: ["#root"])
    parent: list[int] = field(default_factory=lambda: [-1])
    depth: list[int] = field(default_factory=lambda: [0])
    groups: list[int] = field(default_factory=lambda: [0])
    hidden: list[bool] = field(default_factory=lambda: [False])
    label: list[int] = field(default_factory=lambda: [-1])
    segments: list[tuple[int, int, str]] = field(default_factory=list)


def _attributes(raw: str, labelled: bool) -> tuple[int, bool, int]:
    """(bits of the lexicon groups, hidden, training label)."""
    bits, hidden, label = 0, False, -1
    for name, a, b, c in _ATTRIBUTE.findall(raw):
        name, value = name.lower(), a or b or c
        if name in ("class", "id", "role", "itemprop", "aria-label", "data-role"):
            for word in _WORDS.findall(value.lower()):
                k = _GROUP_OF.get(word)
                if k is not None:
                    bits |= 1 << k
        elif name == "hidden" or name == "aria-hidden" and value == "true" or name == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.I):
            hidden = True
        elif labelled and name == "data-y":
            label = int(value)
    return bits, hidden, label


def read(source: str | None, labelled: bool = False) -> Page:
    page = Page()
    if not source:
        return page
    tag, parent, depth, segments = page.tag, page.parent, page.depth, page.segments
    stack, block, at, end = [0], 0, 0, len(source)
    last = source.rfind(">") + 1  # no tag ends behind it
    still = Counter()  # open elements by tag, so that a deep stack is searched only for what it holds

    def text_until(stop: int) -> None:
        if stop > at:
            segments.append((stack[-1], block, source[at:stop]))

    def leave(k: int) -> None:
        for element in stack[k:]:
            still[tag[element]] -= 1
        del stack[k:]

    def close(kinds: frozenset, walls: frozenset) -> None:
        if not any(still[kind] for kind in kinds):
            return
        for k in range(len(stack) - 1, 0, -1):
            name = tag[stack[k]]
            if name in kinds:
                leave(k)
                return
            if name in walls:
                return

    p_only = frozenset({"p"})
    while at < end:
        m = (_TOKEN if at < last else _REST).search(source, at)
        if m is None:
            text_until(end)
            break
        text_until(m.start())
        if at >= last:
            break
        at = m.end()
        name = m[2]
        if not name:
            continue
        name = name.lower()
        if m[1]:  # an end tag
            if name in BLOCK:
                block += 1
            for k in range(len(stack) - 1, 0, -1) if still[name] else ():
                if tag[stack[k]] == name:
                    leave(k)
                    break
                if name not in BLOCK and tag[stack[k]] in BLOCK:
                    break  # a stray end tag of an inline element
            continue
        if name == "br":
            segments.append((stack[-1], block, " "))
            continue
        if name in BLOCK:
            block += 1
            if name in _CLOSES_P:
                close(p_only, _P_WALLS)
            if name in _ENDS:
                close(*_ENDS[name])
        if tag[stack[-1]] == "head" and name not in _IN_HEAD:
            leave(len(stack) - 1)
        raw = m[3]
        bits, hidden, label = _attributes(raw, labelled) if raw and not raw.isspace() else (0, False, -1)
        tag.append(name)
        parent.append(stack[-1])
        depth.append(len(stack))
        page.groups.append(bits)
        page.hidden.append(hidden)
        page.label.append(label)
        if name in RAW:
            stop = re.compile(rf"</{re.escape(name)}(?=[\s/>]|\Z)", re.I).search(source, at)
            here = stop.start() if stop else end
            if here > at:
                segments.append((len(tag) - 1, block, source[at:here]))
            at = here
            if stop:
                gone = source.find(">", here)
                at = end if gone < 0 else gone + 1
        elif name not in VOID and (name in BLOCK or not raw.endswith("/")):  # HTML ignores the slash of a block
            stack.append(len(tag) - 1)
            still[name] += 1
    return page


def text_of(page: Page, kept) -> str:
    """Kept segments: references decoded, white space within a block to one space, blocks joined by one space."""
    blocks, last, parts = [], None, []
    for element, block, text in page.segments:
        if not kept[element]:
            continue
        if block != last and parts:
            blocks.append("".join(parts))
            parts = []
        last = block
        parts.append(_html.unescape(text) if "&" in text else text)
    if parts:
        blocks.append("".join(parts))
    return " ".join(t for t in (" ".join(b.split()) for b in blocks) if t)
