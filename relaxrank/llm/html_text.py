"""Main text of web pages: a tree-structured graphical model over the DOM.

Every element is a node with a hidden label, content or not. Unary potentials come from its tag, the words of its
class, id and role, its text and link density; pairwise potentials tie each child to its parent, by kind of child tag.
Messages go up from the leaves and back down (sum-product, exact on a tree) and give each element's probability of
being content. The text of elements above one half is kept, in page order.

Unary weights are fitted by logistic regression and pairwise potentials from label counts, on labelled pages; the
default model is trained on ``labelled_pages``, which builds pages with known labels from many layouts by a seed.

Defined results: null, empty and text-free html give the empty text; unclosed and stray tags are repaired as browsers
do in the common cases; every text is decoded, none is cut off; repeated rows and further columns change nothing.
"""

from __future__ import annotations

import html as _html
import math
import random
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Nothing is tried twice: quantifiers keep what they took, and a tag's attributes may hold ``>`` between quotes.
_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*+>?|<(/?)([a-zA-Z][^\s/>]*+)((?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)>", re.S)
#: The same where quotes mean nothing, for the rest of a page with a tag whose quotes don't close.
_BLIND = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*+>?|<(/?)([a-zA-Z][^\s/>]*+)([^>]*+)>", re.S)
_START = re.compile(r"<(?:[!?]|/?[a-zA-Z])")
_ATTRIBUTE = re.compile(r"([^\s=/\"'<>]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
_WORD = re.compile(r"[a-z]+")

# HTML element names by their roles in the standard.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
HIDDEN = frozenset("script style noscript template head title iframe object svg math canvas audio video select datalist textarea".split())
RAW = frozenset("script style textarea title noscript iframe xmp".split())
BLOCK = frozenset(
    "address article aside blockquote body button center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 header hgroup html label legend li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul".split()
)
CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre section table ul".split())
#: A start tag closes an open element of these names, up to one of the stops.
CLOSES = {
    "li": ({"li"}, {"ul", "ol", "menu", "dir"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "option": ({"option"}, {"select", "datalist"}),
    "tr": ({"tr", "td", "th"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}), "tbody": ({"tbody", "thead", "tr", "td", "th"}, {"table"}), "tfoot": ({"tbody", "thead", "tr", "td", "th"}, {"table"}),
}
INLINE_KIND, BLOCK_KIND, SECTION_KIND = range(3)
_SECTIONS = frozenset("article aside body div footer form header main nav section table ul ol dl menu details dialog fieldset".split())


@dataclass
class Tree:
    """Elements in page order (a parent before its children) and the texts between tags."""

    tag: list[str] = field(default_factory=list)
    words: list[tuple[str, ...]] = field(default_factory=list)
    parent: list[int] = field(default_factory=list)
    #: (node, text) for a text, (-1, "") for the edge of a block, (-2, "") for a line break
    flow: list[tuple[int, str]] = field(default_factory=list)


def _names(attributes: str) -> tuple[str, ...]:
    out: list[str] = []
    for m in _ATTRIBUTE.finditer(attributes):
        name = m[1].lower()
        if name in ("class", "id", "role", "aria-label", "itemprop"):
            value = _html.unescape(m[2] or m[3] or m[4] or "")
            out += _WORD.findall(re.sub(r"([a-z])([A-Z])", r"\1 \2", value).lower())
        elif name in ("hidden", "aria-hidden"):
            out.append("hidden")
    return tuple(dict.fromkeys(out))


def parse(page: str) -> Tree:
    tree = Tree(["html"], [()], [-1])
    stack, flow, at, hidden = [0], tree.flow, 0, 0
    tags = tree.tag
    last = page.rfind(">")
    open_ = Counter(["html"])  # open elements by name, so that the stack is searched only for what it holds
    walls = [0]  # places in the stack of paragraphs and blocks
    token, met = _TOKEN, set()

    def close(n: int) -> None:
        """Close the elements from position n of the stack on."""
        nonlocal hidden
        while walls and walls[-1] >= n:
            walls.pop()
        for i in stack[n:]:
            open_[tags[i]] -= 1
            hidden -= tags[i] in HIDDEN
            if tags[i] in BLOCK:
                flow.append((-1, ""))
        del stack[n:]

    def text(s: str) -> None:
        if s and not hidden:
            flow.append((stack[-1], _html.unescape(s)))

    begin = 0  # of the text that waits
    while start := _START.search(page, at):
        m = token.match(page, start.start())
        if m is None and token is _TOKEN:  # the tag's quotes don't close before the page ends
            token = _BLIND
            m = token.match(page, start.start())
        if m is None:
            if start.start() > last:
                break
            at = start.end()
            continue
        if m.start() > begin:
            text(page[begin : m.start()])
        begin = at = m.end()
        name = m[2]
        if name is None:
            if m[0].startswith("<![CDATA["):
                text(m[0][9:].removesuffix("]]>"))
            continue
        name = name.lower()
        if m[1]:
            if name == "br":
                flow.append((-2, ""))
            if open_[name] > (name == "html"):
                close(next(k for k in range(len(stack) - 1, 0, -1) if tags[stack[k]] == name))
            continue
        if name == "html" or name == "body" and name in met:
            continue
        met.add(name)
        if name in CLOSES_P and tags[stack[walls[-1]]] == "p":
            close(walls[-1])
        if name in CLOSES:
            gone, stops = CLOSES[name]
            cut, held = 0, sum(open_[g] for g in gone)
            for k in range(len(stack) - 1, 0, -1):
                if not held or tags[stack[k]] in stops:
                    break
                if tags[stack[k]] in gone:
                    cut, held = k, held - 1
            if cut:
                close(cut)
        if name == "body" or name not in HIDDEN and name not in ("meta", "link", "base") and len(stack) > 1 and tags[stack[-1]] == "head":
            if open_["head"]:
                close(next(k for k in range(len(stack) - 1, 0, -1) if tags[stack[k]] == "head"))
        if name in ("br", "hr"):
            flow.append((-2 if name == "br" else -1, ""))
            continue
        if name in VOID or m[3].endswith("/") and name in ("svg", "path", "use"):
            continue
        tags.append(name)
        tree.words.append(_names(m[3]) if m[3] else ())
        tree.parent.append(stack[-1])
        stack.append(len(tags) - 1)
        open_[name] += 1
        if name == "p" or name in BLOCK:
            walls.append(len(stack) - 1)
        hidden += name in HIDDEN
        if name in BLOCK:
            flow.append((-1, ""))
        if name in RAW:
            end = re.compile(rf"</{name}\s*>", re.I).search(page, at)
            begin, at = at, end.start() if end else len(page)
    text(page[begin:])
    close(0)
    return tree


def features(tree: Tree) -> list[list[str]]:
    """Names of the features that hold for each element."""
    n = len(tree.tag)
    chars, links, marks = [0] * n, [0] * n, [0] * n
    in_link = [False] * n
    for i in range(1, n):
        in_link[i] = tree.tag[i] == "a" or in_link[tree.parent[i]]
    for i, s in tree.flow:
        if i >= 0:
            k = len(s.strip())
            chars[i] += k
            if in_link[i]:
                links[i] += k
            marks[i] += s.count(". ") + s.count(", ") + s.count("।") + s.count("。")
    for i in range(n - 1, 0, -1):
        p = tree.parent[i]
        chars[p] += chars[i]
        links[p] += links[i]
        marks[p] += marks[i]
    out = []
    for i in range(n):
        own = ["bias", f"tag={tree.tag[i]}"]
        own += [f"word={w}" for w in tree.words[i]]
        if tree.tag[i] in _SECTIONS:
            density = links[i] / chars[i] if chars[i] else 0.0
            own.append(f"link={min(4, int(density * 5))}")
            own.append(f"length={min(4, int(math.log10(chars[i] + 1)))}")
            own.append(f"marks={min(3, marks[i])}")
        out.append(own)
    return out


def kind(tag: str) -> int:
    return SECTION_KIND if tag in _SECTIONS else BLOCK_KIND if tag in BLOCK else INLINE_KIND


@dataclass
class Model:
    unary: dict[str, float]
    #: per kind of child tag, log potential [parent label][child label]
    pair: list[list[list[float]]]


def marginals(tree: Tree, model: Model) -> list[float]:
    """Probability of content for each element, by one pass of messages up and one down. All in log odds."""
    n = len(tree.tag)
    get, tags = model.unary.get, tree.tag
    belief = [sum(get(f, 0.0) for f in own) for own in features(tree)]
    pairs = [[[math.exp(x) for x in row] for row in p] for p in model.pair]
    up = [0.0] * n
    for i in range(n - 1, 0, -1):
        p = pairs[kind(tags[i])]
        o = math.exp(max(-30.0, min(30.0, belief[i])))
        up[i] = math.log((p[1][0] + p[1][1] * o) / (p[0][0] + p[0][1] * o))
        belief[tree.parent[i]] += up[i]
    for i in range(1, n):
        p = pairs[kind(tags[i])]
        o = math.exp(max(-30.0, min(30.0, belief[tree.parent[i]] - up[i])))
        belief[i] += math.log((p[0][1] + p[1][1] * o) / (p[0][0] + p[1][0] * o))
    return [1.0 / (1.0 + math.exp(-max(-30.0, min(30.0, b)))) for b in belief]


def render(tree: Tree, keep: list[bool]) -> str:
    """Texts of kept elements: white space inside a block becomes one space, blocks are joined by one."""
    blocks: list[str] = []
    cur: list[str] = []
    for i, s in tree.flow:
        if i >= 0:
            if keep[i]:
                cur.append(s)
        elif i == -2:
            cur.append(" ")
        elif cur:
            blocks.append(" ".join("".join(cur).split()))
            cur = []
    blocks.append(" ".join("".join(cur).split()))
    return " ".join(b for b in blocks if b)


def extract(page: str | None, model: Model) -> str:
    if not page:
        return ""
    tree = parse(page)
    return render(tree, [p > 0.5 for p in marginals(tree, model)])


def train(pages: list[tuple[Tree, list[int]]], ridge: float = 0.3, rounds: int = 25) -> Model:
    """``pages``: trees with a label per element. Logistic unary weights; pairwise log potentials from label counts."""
    names: dict[str, int] = {}
    rows: list[list[int]] = []
    labels: list[int] = []
    counts = np.full((3, 2, 2), 1.0)
    for tree, own in pages:
        for i, f in enumerate(features(tree)):
            if tree.tag[i] in HIDDEN:
                continue
            rows.append([names.setdefault(x, len(names)) for x in f])
            labels.append(own[i])
            if i:
                counts[kind(tree.tag[i]), own[tree.parent[i]], own[i]] += 1
    x = np.zeros((len(rows), len(names)))
    for i, r in enumerate(rows):
        x[i, r] = 1
    y, w = np.array(labels, dtype=float), np.zeros(len(names))
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        hess = (x * (p * (1 - p))[:, None]).T @ x + ridge * np.eye(len(names))
        w -= np.linalg.solve(hess, x.T @ (p - y) + ridge * w)
    pair = []
    for c in counts:
        joint = c / c.sum()
        pair.append(np.log(joint / (joint.sum(axis=1, keepdims=True) * joint.sum(axis=0, keepdims=True))).tolist())
    return Model({k: float(w[i]) for k, i in names.items()}, pair)


_BOILER_WORDS = {
    "nav": "nav menu navbar navigation breadcrumb breadcrumbs pagination pager toc topbar".split(),
    "header": "header masthead banner top logo site".split(),
    "footer": "footer bottom copyright legal colophon".split(),
    "aside": "sidebar aside widget related recommended popular trending rail secondary".split(),
    "ad": "ad ads advert advertisement adsense sponsor sponsored promo promotion".split(),
    "notice": "cookie consent notice gdpr popup modal overlay newsletter subscribe alert signup".split(),
    "comments": "comment comments respond replies disqus discussion reply thread".split(),
    "form": "form search login contact".split(),
    "share": "share social sharing follow tags meta toolbar buttons".split(),
}
_CONTENT_WORDS = "article content main post entry story body text prose page hentry".split()
#: A boilerplate part's own elements, where the standard has one.
_OWN_TAG = {"nav": "nav", "header": "header", "footer": "footer", "aside": "aside", "form": "form"}


def labelled_pages(n: int = 400, seed: int = 20) -> list[tuple[Tree, list[int]]]:
    """Pages from random layouts with the label of every element (1: content)."""
    rng = random.Random(seed)

    def sentence(least: int = 4, most: int = 18) -> str:
        s = " ".join("".join(rng.choice("bcdfglmnprst") + rng.choice("aeiou") for _ in range(rng.randint(1, 4))) for _ in range(rng.randint(least, most)))
        return s.capitalize() + rng.choice([". ", ". ", "", "! "])

    def prose(k: int) -> str:
        return "".join(sentence() for _ in range(k)).replace(" na ", ", na ")

    def mark(word: str | None) -> str:
        if word is None:
            return ""
        extra = rng.choice(["", f" {rng.choice('abcxyz')}{rng.randint(1, 9)}", f"-{rng.choice(['wrap', 'box', 'inner', 'list', 'block'])}"])
        return f' {rng.choice(["class", "class", "id"])}="{word}{extra}"'

    def element(label: int, tag: str, inner: str, word: str | None = None) -> str:
        return f"<{tag} data-y={label}{mark(word)}>{inner}</{tag}>"

    def inline(label: int, s: str) -> str:
        return element(label, rng.choice(["b", "i", "em", "strong", "span", "a", "code"]), s) if rng.random() < 0.25 else s

    def paragraphs(label: int, k: int) -> str:
        out = []
        for _ in range(k):
            r = rng.random()
            if r < 0.7:
                out.append(element(label, "p", inline(label, prose(rng.randint(1, 6))) + inline(label, sentence())))
            elif r < 0.78:
                out.append(element(label, rng.choice(["h2", "h3"]), sentence(2, 6)))
            elif r < 0.86:
                out.append(element(label, rng.choice(["ul", "ol"]), "".join(element(label, "li", inline(label, sentence(2, 12))) for _ in range(rng.randint(2, 5)))))
            elif r < 0.9:
                out.append(element(label, "blockquote", element(label, "p", prose(2))))
            elif r < 0.93:
                out.append(element(label, "figure", element(label, "figcaption", sentence())))
            elif r < 0.96:
                out.append(element(label, "table", element(label, "tr", "".join(element(label, "td", sentence(1, 3)) for _ in range(3)))))
            else:
                out.append(element(label, rng.choice(["div", "section", "pre"]), prose(2)))
        return "".join(out)

    def boiler(what: str) -> str:
        word = rng.choice(_BOILER_WORDS[what])
        tag = _OWN_TAG.get(what)
        if tag is None or rng.random() < 0.35:
            tag = rng.choice(["div", "div", "section", "aside", "p"] if what in ("ad", "notice") else ["div", "div", "section"])
        else:
            word = word if rng.random() < 0.4 else None
        links = element(0, "ul", "".join(element(0, "li", element(0, "a", sentence(1, 3))) for _ in range(rng.randint(2, 7))))
        if what in ("nav", "share"):
            inner = links if rng.random() < 0.7 else "".join(element(0, "a", sentence(1, 2)) for _ in range(4))
        elif what == "comments":
            inner = element(0, "h3", sentence(1, 3)) + "".join(element(0, rng.choice(["div", "li", "article", "p"]), element(0, "p", prose(rng.randint(1, 3))), rng.choice([None, "comment"])) for _ in range(rng.randint(1, 4)))
        elif what == "form":
            inner = element(0, "label", sentence(1, 3)) + element(0, "button", sentence(1, 2)) + (element(0, "p", sentence()) if rng.random() < 0.3 else "")
        elif what == "header":
            inner = element(0, rng.choice(["a", "span", "h1", "p"]), sentence(1, 4)) + (links if rng.random() < 0.4 else "")
        elif what == "footer":
            inner = rng.choice([sentence(2, 9), element(0, "p", sentence(2, 9)), links + sentence(2, 5)])
        elif what == "aside":
            inner = element(0, rng.choice(["h2", "h3", "h4"]), sentence(1, 3)) + rng.choice([links, element(0, "p", prose(rng.randint(1, 3)))])
        else:
            inner = rng.choice([sentence(), element(0, "p", prose(rng.randint(1, 2))), element(0, "span", sentence()) + element(0, "a", sentence(1, 2))])
        return element(0, tag, inner, word)

    out = []
    for _ in range(n):
        title = element(1, "h1", sentence(2, 8))
        if rng.random() < 0.2:
            title = element(1, "header", title + (element(1, "p", sentence()) if rng.random() < 0.4 else ""), rng.choice([None, "entry"]))
        body = paragraphs(1, rng.randint(2, 9))
        for what in rng.sample(["ad", "share", "form", "notice", "aside", "comments", "nav"], rng.choice([0, 0, 1, 1, 2])):
            extra = boiler(what)
            body = rng.choice([body + extra, extra + body, paragraphs(1, 2) + extra + body])
        r = rng.random()
        if r < 0.55:
            core = element(1, "article", title + body, rng.choice([None, None, *_CONTENT_WORDS]))
        elif r < 0.75:
            core = element(1, rng.choice(["div", "section"]), title + body, rng.choice(_CONTENT_WORDS))
        else:
            core = element(1, "main", title + body, rng.choice([None, *_CONTENT_WORDS]))
        if rng.random() < 0.25:
            core = element(1, rng.choice(["main", "div"]), core, rng.choice([None, *_CONTENT_WORDS]))
        before = "".join(boiler(w) for w in ("notice", "header", "nav", "ad", "form") if rng.random() < 0.5)
        after = "".join(boiler(w) for w in ("share", "comments", "aside", "ad", "nav", "form", "footer", "notice") if rng.random() < 0.45)
        whole = before + core + after
        if rng.random() < 0.4:
            whole = element(0, "div", whole, rng.choice([None, "wrapper", "container", "site", "page"]))
        source = f"<html><head><title>x</title></head><body data-y=0>{whole}</body></html>"
        out.append(_with_labels(source))
    return out


def _with_labels(source: str) -> tuple[Tree, list[int]]:
    labels = [0] + [int(m[2] or 0) for m in re.finditer(r"<(?!/)(?!html|!)([a-z0-9]+)(?: data-y=(\d))?[^>]*>", source)]
    tree = parse(re.sub(r" data-y=\d", "", source))
    if len(labels) != len(tree.tag):
        raise AssertionError("labels and elements differ")
    return tree, labels


@lru_cache(maxsize=2)
def default_model(pages: int = 400, seed: int = 20) -> Model:
    return train(labelled_pages(pages, seed))


def texts(pages: DataFrame, *, html: str = "html", model: Model | None = None):
    """``pages`` with a column ``text`` of main texts in place of one of that name."""
    return pages.withColumn("text", extractor(model or default_model())(F.col(html)))


def extractor(model: Model):
    def run(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for own in parts:
            yield pd.Series([extract(p if isinstance(p, str) else None, model) for p in own], dtype=object)

    run.__annotations__ = {"parts": Iterator[pd.Series], "return": Iterator[pd.Series]}
    return F.pandas_udf(run, "string")

