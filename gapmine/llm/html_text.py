"""Main-text extraction: boosted trees over DOM elements, then a decoding that respects the tree.

Each element has features of itself, its subtree (text, link and tag density), its attribute words, its depth, its siblings and its
ancestors. Boosted trees, trained here on pages that a seeded generator writes in many layouts, give its log odds of
belonging to the article. The decoding takes the best ancestor-closed set of elements: an element stays only if all above it stay,
so an element and its ancestors never contradict each other.

Defined results: null and empty pages give an empty text; broken markup is read as browsers do where that changes text; repeated pages are
extracted one by one; very long pages are read whole; an empty table gives an empty result.
"""

from __future__ import annotations

import random
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import boosting, dom

#: Elements whose text is never shown as text.
SILENT = frozenset("script style noscript template head title meta link iframe object embed svg canvas audio video noframes xmp".split())
CONTROLS = frozenset("form button input select option textarea label fieldset legend datalist".split())
_KINDS = (
    frozenset({"p"}), frozenset("h1 h2 h3 h4 h5 h6".split()), frozenset("ul ol dl menu".split()), frozenset("li dt dd".split()), frozenset({"a"}), frozenset({"div"}),
    frozenset({"section"}), frozenset({"article", "main"}), frozenset({"nav"}), frozenset({"header"}), frozenset({"footer"}), frozenset({"aside"}), CONTROLS, SILENT,
    frozenset("table tbody thead tfoot tr td th caption".split()), frozenset("blockquote pre figure figcaption code".split()), frozenset("html body #root".split()),
)
_KIND_OF = {name: k for k, names in enumerate(_KINDS) for name in names}
_INLINE = len(_KINDS)
_NK, _NG = len(_KINDS) + 1, len(dom.GROUPS)


def features(pages: list[dom.Page]) -> tuple[np.ndarray, np.ndarray]:
    """(feature rows of all elements of all pages, first row of each page)."""
    counts = [len(p.tag) for p in pages]
    starts = np.concatenate(([0], np.cumsum(counts))).astype("int64")
    n = int(starts[-1])
    own, link, commas = [0] * n, [0] * n, [0] * n
    kind, parent, depth, groups, hidden = [], [], [], [], []
    for page, s in zip(pages, starts.tolist()):
        tag = page.tag
        kind += [_KIND_OF.get(t, _INLINE) for t in tag]
        parent += [s + q if q >= 0 else s for q in page.parent]
        depth += page.depth
        groups += page.groups
        hidden += page.hidden
        for element, _, text in page.segments:
            if tag[element] in SILENT:
                continue
            size = len(text.strip())
            if size:
                own[s + element] += size
                commas[s + element] += text.count(",") + text.count(".")
                if tag[element] == "a":
                    link[s + element] += size
    sub, sub_link, sub_commas, children, tags, paragraphs = own[:], link[:], commas[:], [0] * n, [1] * n, [0] * n
    above_kinds, above_groups, place = [0] * n, [0] * n, [0] * n
    for i in range(n - 1, -1, -1):
        q = parent[i]
        if q != i:
            sub[q] += sub[i]
            sub_link[q] += sub_link[i]
            sub_commas[q] += sub_commas[i]
            tags[q] += tags[i]
            paragraphs[q] += paragraphs[i] + (kind[i] == 0)
            children[q] += 1
    seen = [0] * n
    for i in range(n):
        q = parent[i]
        if q != i:
            above_kinds[i] = above_kinds[q] | 1 << kind[q]
            above_groups[i] = above_groups[q] | groups[q]
            hidden[i] = hidden[i] or hidden[q]
            place[i] = seen[q]
            seen[q] += 1
    kind, parent, groups, above_kinds, above_groups = (np.array(v, "int64") for v in (kind, parent, groups, above_kinds, above_groups))
    sub, own, sub_link, sub_commas, tags, children, paragraphs, place, depth = (np.array(v, "float64") for v in (sub, own, sub_link, sub_commas, tags, children, paragraphs, place, depth))
    root = np.repeat(starts[:-1], counts)
    total = np.maximum(sub[root], 1)
    bits = lambda v, k: ((v[:, None] >> np.arange(k)) & 1).astype("float64")
    columns = [
        depth, np.log1p(own), np.log1p(sub), sub / total, sub_link / np.maximum(sub, 1), sub / tags, sub_commas / np.maximum(sub, 1) * 100, np.log1p(children),
        np.log1p(tags), np.log1p(paragraphs), place, place / np.maximum(children[parent], 1), children[parent], np.log1p(sub[parent]), sub / np.maximum(sub[parent], 1),
        sub_link[parent] / np.maximum(sub[parent], 1), np.array(hidden, "float64"),
    ]
    x = np.column_stack([*columns, np.eye(_NK)[kind], bits(groups, _NG), bits(above_kinds, _NK), bits(above_groups, _NG)])
    return x, starts


def decode(page: dom.Page, odds: np.ndarray) -> list[bool]:
    """The best ancestor-closed set of elements: each stays or goes with everything below it."""
    n = len(page.tag)
    best = odds.tolist()
    for i, name in enumerate(page.tag):
        if name in SILENT:
            best[i] = -1e9
    for i in range(n - 1, 0, -1):
        if best[i] > 0:
            best[page.parent[i]] += best[i]
    kept = [True] * n
    for i in range(1, n):
        kept[i] = kept[page.parent[i]] and best[i] > 0
    return kept


# --- training pages ---

_SYLLABLES = "the an on re ti ou er st la de en ich ver que ción do ra ble ing ha li mo su tor".split()


class _Writer:
    def __init__(self, seed: int):
        self.r = random.Random(seed)
        self.plain = False  # this page gives its semantic tags no attributes

    def words(self, lo: int, hi: int) -> str:
        r = self.r
        out = ["".join(r.choice(_SYLLABLES) for _ in range(r.randint(1, 4))) + r.choice(["", "", "", "", ",", "."]) for _ in range(r.randint(lo, hi))]
        return " ".join(out).capitalize()

    def tag(self, name: str, inner: str, label: int, hint: str = "") -> str:
        return f'<{name}{f" {hint}" if hint else ""} data-y="{label}">{inner}</{name}>'

    def hint(self, *groups: str, bare: float = 0.3) -> str:
        r = self.r
        if r.random() < bare or self.plain and bare >= 0.4:
            return ""
        word = r.choice(dom.LEXICON[r.choice(groups)].split())
        return f'{r.choice(["class", "class", "id"])}="{r.choice(["", "", "site-", "js-", "c-"])}{word}{r.choice(["", "", "-wrap", "-box", " block"])}"'

    def links(self, label: int, lo: int = 3, hi: int = 12) -> str:
        items = "".join(self.tag("li", self.tag("a", self.words(1, 3), label, 'href="/x"'), label) for _ in range(self.r.randint(lo, hi)))
        return self.tag("ul", items, label)

    def paragraphs(self, label: int, lo: int, hi: int, most: int = 90) -> str:
        r, out = self.r, []
        for _ in range(r.randint(lo, hi)):
            text = self.words(1 if r.random() < 0.2 else 5, r.choice([6, 30, most]))
            if r.random() < 0.3:
                text += " " + self.tag(r.choice(["b", "i", "em", "strong", "span", "a", "code"]), self.words(1, 6), label) + " " + self.words(2, 12)
            if r.random() < 0.1:
                text = f"<b data-y='{label}'>" + text + "<br>"
            out.append(self.tag("p", text, label))
        return "".join(out)

    def boilerplate(self) -> str:
        r = self.r
        what = r.choice(["menu", "menu", "head", "foot", "side", "advert", "notice", "form", "comment", "share", "advert"])
        if what == "menu":
            name = r.choice(["nav", "nav", "div"])
            return self.tag(name, self.links(0), 0, self.hint("menu", bare=0.6 if name == "nav" else 0.2))
        if what == "head":
            return self.tag("header", self.tag(r.choice(["h1", "div", "a"]), self.words(1, 4), 0) + (self.links(0) if r.random() < 0.5 else ""), 0, self.hint("head", bare=0.6))
        if what == "foot":
            name = r.choice(["footer", "footer", "div"])
            inner = r.choice(["&copy; ", ""]) + r.choice([self.words(3, 30), self.paragraphs(0, 1, 2, 20)])
            return self.tag(name, (self.links(0) if r.random() < 0.4 else "") + inner, 0, self.hint("foot", bare=0.7 if name == "footer" else 0))
        if what == "side":
            name = r.choice(["aside", "div"])
            return self.tag(name, self.tag("h3", self.words(1, 4), 0) + r.choice([self.links(0), ""]) + self.paragraphs(0, 1, 2, 40), 0, self.hint("side", bare=0.7 if name == "aside" else 0))
        if what == "advert":
            return self.tag("div", r.choice([self.words(2, 30), self.paragraphs(0, 1, 2, 20)]), 0, self.hint("advert", bare=0))
        if what == "notice":
            return self.tag(r.choice(["div", "section"]), self.paragraphs(0, 1, 2, 30) + (self.tag("button", self.words(1, 2), 0) if r.random() < 0.5 else ""), 0, self.hint("notice", bare=0))
        if what == "form":
            return self.tag("form", self.tag("label", self.words(1, 5), 0) + self.tag("button", self.words(1, 2), 0) + (self.paragraphs(0, 0, 1, 15)), 0, self.hint("form"))
        if what == "comment":
            each = "".join(self.tag(r.choice(["li", "div", "article"]), self.tag("b", self.words(1, 2), 0) + self.paragraphs(0, 1, 3, 40), 0, self.hint("comment")) for _ in range(r.randint(1, 6)))
            return self.tag(r.choice(["section", "div", "ol"]), self.tag("h3", self.words(1, 3), 0) + each, 0, self.hint("comment", bare=0))
        return self.tag("div", self.links(0, 2, 5), 0, self.hint("share", bare=0))

    def article(self) -> str:
        r = self.r
        parts = [self.tag("h1", self.words(2, 14), 1)] if r.random() < 0.85 else []
        for _ in range(r.choice([1, 1, 1, 2, 3, 4])):
            if r.random() < 0.25:
                parts.append(self.tag(r.choice(["h2", "h3"]), self.words(1, 8), 1))
            parts.append(self.paragraphs(1, 1, r.choice([1, 2, 6])))
            if r.random() < 0.15:
                parts.append(self.tag("ul", "".join(self.tag("li", self.words(3, 25), 1) for _ in range(r.randint(2, 6))), 1))
            if r.random() < 0.1:
                parts.append(self.tag("blockquote", self.paragraphs(1, 1, 2), 1))
            if r.random() < 0.1:
                cells = "".join(self.tag("tr", "".join(self.tag("td", self.words(1, 4), 1) for _ in range(3)), 1) for _ in range(3))
                parts.append(self.tag("table", cells, 1))
            if r.random() < 0.15:
                parts.append(self.boilerplate())
        inner = "".join(parts)
        if r.random() < 0.25:
            inner = self.tag(r.choice(["div", "section"]), inner, 1, self.hint("content"))
        name = r.choice(["article", "article", "main", "div", "section"])
        return self.tag(name, inner, 1, self.hint("content", bare=0.4 if name in ("article", "main") else 0.1))

    def page(self) -> str:
        r = self.r
        self.plain = r.random() < 0.4
        before = "".join(self.boilerplate() for _ in range(r.randint(0, 3)))
        after = "".join(self.boilerplate() for _ in range(r.randint(0, 4)))
        body = before + self.article() + after
        if r.random() < 0.3:
            body = self.tag("div", body, 1, 'class="wrapper"')
        script = '<script data-y="0">var t="</p>";</script>' if r.random() < 0.5 else ""
        return f'<!DOCTYPE html><html data-y="1"><head data-y="0"><title data-y="0">{self.words(1, 9)}</title></head><body data-y="1">{script}{body}</body></html>'


@lru_cache(maxsize=2)
def trained(seed: int = 3, pages: int = 800, trees: int = 60) -> boosting.Boosted:
    """Trees learned from generated pages; the same for the same arguments."""
    writer = _Writer(seed)
    read = [dom.read(writer.page(), labelled=True) for _ in range(pages)]
    x, _ = features(read)
    y = np.array([1 if label < 0 else label for p in read for label in p.label], "float64")
    return boosting.fit(x, y, trees=trees)


def texts_of(sources: list[str | None], model: boosting.Boosted) -> list[str]:
    pages = [dom.read(s) for s in sources]
    x, starts = features(pages)
    odds = model.score(x)
    return [dom.text_of(p, decode(p, odds[a:b])) for p, a, b in zip(pages, starts[:-1], starts[1:])]


def extract(pages: DataFrame, *, html_col: str = "html", model: boosting.Boosted | None = None, at_once: int = 64) -> DataFrame:
    """pages with main_text; at_once pages are classified together."""
    shared = pages.sparkSession.sparkContext.broadcast(model or trained())

    def run(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for sources in batches:
            out: list[str] = []
            values = sources.to_pylist()
            for at in range(0, len(values), at_once):
                out += texts_of(values[at : at + at_once], shared.value)
            yield pa.array(out, pa.string())

    kept = pages.drop("main_text")
    return kept.withColumn("main_text", F.arrow_udf(run, "string")(F.col(html_col)))
