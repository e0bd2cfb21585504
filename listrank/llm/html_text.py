"""Main text of web pages by a maximum-scoring run of tokens.

A page falls into words and tags. A word scores the learned log-odds of main text of the place it
stands in: its innermost block, whether inside a link, the elements around it and the words in their
class, id, role and label. A tag scores the negative weight learned for its name. One linear scan finds
the contiguous run of highest total, the main region. Words inside it that score below zero because of
the boxes around them (a menu, an advert, a form, comments) are left out; such a box counts once in
the scan, like a tag, so that it may stand inside the main region.

All of this is evidence with learned weights and none of it a veto: what an element that holds most of
the page's words says against them does not count, unless an article or main element stands outside it.
Scripts, styles and other raw elements hold no words at all.

Weights come from labelled pages: (html, main text) pairs. ``default_weights`` learns them from pages of
varied layout composed here that carry their own labels; ``learn`` takes any others.

Defined results: null or empty html gives an empty text; broken or unclosed markup is closed where its
parent ends; a line break or image inside a block is white space; repeated rows give equal texts; null
ids stay null; other columns are not read.
"""

from __future__ import annotations

import html as entities
import math
import re
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<(script|style|noscript|template|iframe|svg|select|textarea|title)\b(?:[^>\"']|\"[^\"]*\"|'[^']*')*>.*?(?:</\1\s*>|\Z)|<[!?][^>]*>|</?([a-zA-Z][a-zA-Z0-9-]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>", re.S | re.I)
_BLANK = re.compile(r"\s+")
_ATTRIBUTE = re.compile(r"([^\s=\"'/>]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")

VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Elements that stay in the line of their parent; those of ``GAPS`` part words.
INLINE = frozenset("a abbr b bdi bdo big br cite code data del dfn em font i img ins kbd label mark q s samp small span strike strong sub sup time tt u var wbr".split())
GAPS = frozenset(("br", "img"))
#: A start tag of these closes an open one of its kind, or an open paragraph.
ITEMS = frozenset("p li dt dd tr td th option h1 h2 h3 h4 h5 h6".split())
#: Attributes whose words are evidence, elements on which they are not, and words of class names that describe a layout.
MARKS = frozenset(("class", "id", "role", "aria-label"))
UNMARKED = frozenset("html body h1 h2 h3 h4 h5 h6".split())
STATES = frozenset("no has with without not is open closed".split())
HOLDS = ("article", "main")
#: Elements whose name says nothing about the words in them.
PLAIN = frozenset("html body div section p ul ol li dl dt dd table thead tbody tfoot tr td th caption blockquote pre figure figcaption center fieldset h1 h2 h3 h4 h5 h6 hr details summary address".split())
#: Bounds of a word's score; with nothing against it around, a word scores at least the small one.
MOST, LEAST = 4.0, 0.05


def features(name: str, attributes: str) -> tuple[str, ...]:
    """The evidence that an element gives about the words in it."""
    out = [f"in:{name}"] if name not in INLINE and name not in PLAIN else []
    if attributes and name not in UNMARKED:
        for m in _ATTRIBUTE.finditer(attributes):
            if m[1].lower() in MARKS:
                for part in (m[2] or m[3] or m[4] or "").lower().split():
                    words = [w for w in re.split(r"[^a-z]+", part) if w]
                    if not STATES.intersection(words):
                        out += [f"mark:{w}" for w in words]
    return tuple(dict.fromkeys(out))


@dataclass
class Element:
    parent: int
    name: str
    evidence: tuple[str, ...]
    words: int = 0
    held: int = 0


@dataclass
class Token:
    """One piece of a page: words (``tag`` empty) in an element and line, or a tag."""

    tag: str
    element: int
    block: int
    words: int = 0
    text: str = ""
    place: tuple[str, ...] = ()


def tokens(page: str) -> tuple[list[Token], list[Element]]:
    """The words (run by run) and tags of a page in order, and its elements; the first element is the page."""
    found: list[Token] = []
    elements = [Element(-1, "", ())]
    stack = [0]
    known: dict[tuple[str, str], tuple[str, ...]] = {}
    block, at = 0, 0

    def words(raw: str) -> None:
        if not raw:
            return
        text = entities.unescape(raw)
        names = [elements[e].name for e in stack]
        holder = next((n for n in reversed(names) if n not in INLINE), "")
        place = (f"block:{holder}", "link") if "a" in names else (f"block:{holder}",)
        n = len(text.split())
        found.append(Token("", stack[-1], block, n, text, place))
        elements[stack[-1]].words += n

    for m in _TOKEN.finditer(page):
        words(page[at : m.start()])
        at = m.end()
        raw = m[0]
        name = (m[1] or m[2] or "").lower()
        if m[1] or not name:  # raw text elements, comments, declarations
            continue
        if raw[1] == "/":
            if any(elements[e].name == name for e in stack):
                while elements[stack.pop()].name != name:
                    pass
            block += name not in INLINE
            found.append(Token(f"</{name}>", stack[-1], block))
            continue
        if name not in INLINE:
            block += 1
            if name in ITEMS:
                # a new paragraph or item closes the open one of its kind, and what stands open in it
                for k in range(len(stack) - 1, 0, -1):
                    open_ = elements[stack[k]].name
                    if open_ == name or (open_ == "p" and name != "li"):
                        del stack[k:]
                        break
                    if open_ not in INLINE and open_ != "p":
                        break
        if name not in VOID and not raw.endswith("/>"):
            key = (name, m[3] or "")
            if key not in known:
                known[key] = features(*key)
            elements.append(Element(stack[-1], name, known[key]))
            stack.append(len(elements) - 1)
        found.append(Token(f"<{name}>", stack[-1], block))
        if name in GAPS:
            found.append(Token("", stack[-1], block, 0, " "))
    rest = page[at:]
    words(rest if not re.match(r"<[a-zA-Z/!?]", rest) else "")
    for k in range(len(elements) - 1, 0, -1):
        e, parent = elements[k], elements[elements[k].parent]
        parent.words += e.words
        parent.held += e.words if e.name in HOLDS else e.held
    return found, elements


def surroundings(elements: list[Element]) -> list[frozenset[str]]:
    """For each element the evidence of all elements around it and its own.

    An element with more than half of the page's words gives none but its name, unless more words of
    articles stand outside it than in it.
    """
    out: list[frozenset[str]] = []
    for e in elements:
        inside = e.words if e.name in HOLDS else e.held
        layout = 2 * e.words > elements[0].words and 2 * inside >= elements[0].held
        own = frozenset(x for x in e.evidence if x.removeprefix("in:") in HOLDS) if layout else frozenset(e.evidence)
        out.append(own if e.parent < 0 else out[e.parent] | own)
    return out


def best_run(scores: list[float]) -> tuple[int, int]:
    """(first, after last) of the contiguous run of highest total; of equal totals the one that ends first; empty if none is positive."""
    best, here, start, found = 0.0, 0.0, 0, (0, 0)
    for k, s in enumerate(scores):
        if here <= 0:
            here, start = 0.0, k
        here += s
        if here > best:
            best, found = here, (start, k + 1)
    return found


def learn(pages: list[tuple[str, str]]) -> dict[str, float]:
    """Weights from labelled pages: of places and evidence by logistic regression over words, of tags by how rarely they stand in main text."""
    rows: list[tuple[frozenset[str], int, bool]] = []
    inside: dict[str, float] = defaultdict(float)
    outside: dict[str, float] = defaultdict(float)
    spans = []
    for page, main in pages:
        left: dict[str, int] = defaultdict(int)
        for w in main.split():
            left[w] += 1
        seen, elements = tokens(page)
        around = surroundings(elements)
        is_main = []
        for t in seen:
            own = t.text.split()
            is_main.append(bool(own) and 2 * sum(1 for w in own if left[w] > 0) > len(own))
            if own:
                rows.append((around[t.element].union(t.place), len(own), is_main[-1]))
                for w in own if is_main[-1] else ():
                    left[w] -= 1
        hits = [k for k, x in enumerate(is_main) if x]
        spans.append((seen, around, is_main, range(hits[0], hits[-1] + 1) if hits else range(0)))
    names = sorted({x for kind, _, _ in rows for x in kind})
    number = {x: k for k, x in enumerate(names)}
    x = np.zeros((len(rows), len(names) + 1))
    x[:, -1] = 1
    for k, (kind, _, _) in enumerate(rows):
        x[k, [number[f] for f in kind]] = 1
    y = np.array([m for _, _, m in rows], float)
    weight = np.sqrt([n for _, n, _ in rows])
    for side in (0, 1):
        weight[y == side] *= len(rows) / 2 / max(1e-9, weight[y == side].sum())
    w = np.zeros(len(names) + 1)
    for _ in range(25):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        w = w - np.linalg.solve(x.T @ (x * (weight * p * (1 - p))[:, None]) + 0.5 * np.eye(len(w)), x.T @ (weight * (p - y)) + 0.5 * w)
    out = dict(zip([*names, "constant"], w.tolist(), strict=True))
    for seen, around, is_main, span in spans:
        for k, t in enumerate(seen):
            if t.tag:
                (inside if k in span else outside)[t.tag] += 1
            elif t.words and not is_main[k] and against(out, around[t.element]) < 0:
                (inside if k in span else outside)["box"] += 1
    for tag in {*inside, *outside, "other tag"}:
        odds = math.log((inside[tag] + 0.5) / (outside[tag] + 0.5))
        out[tag] = -0.1 - max(0.0, min(3.0, -odds)) * 0.5
    return out


def against(weights: dict[str, float], around: frozenset[str]) -> float:
    """What speaks against a word in the elements around it; an article around a box does not make the box main text."""
    return sum(min(0.0, weights.get(x, 0.0)) for x in around)


#: Names that the composed pages give to boxes without main text, and to what holds main text or everything.
BOX_NAMES = tuple("ad ads advert advertisement sponsor sponsored promo banner cookie cookies consent notice popup modal newsletter subscribe nav navbar menu breadcrumb breadcrumbs sidebar widget related share social comment comments reply replies respond disqus footer header masthead login search pagination".split())
MAIN_NAMES = tuple("content post entry article main story text body".split())
PAGE_NAMES = tuple("page wrapper container layout site outer row col".split())


def default_pages(n: int = 96) -> list[tuple[str, str]]:
    """Composed pages that carry their labels: main text in several holders, with boxes named in several ways around and inside it."""
    made = []
    for k in range(n):
        if k % 12 == 11:  # hardly any markup
            line = " ".join(f"w{k}x{j}" for j in range(20 + k))
            made.append(((line, f"<p>{line}</p>", f"<body><div>{line}</div>", f"<table><tr><td>{line}</td></tr></table>")[k // 12 % 4], line))
            continue
        count = iter(range(1_000_000))
        main: list[str] = []

        def text(words: int, tag: str = "n", k: int = k, count=count, main: list[str] = main) -> str:
            line = " ".join(f"{tag}{k}x{next(count)}" for _ in range(words))
            if tag == "w":
                main.append(line)
            return line

        def box(j: int, words: int, k: int = k, text=text) -> str:
            name = BOX_NAMES[(7 * k + 5 * j) % len(BOX_NAMES)]
            body = text(words)
            shape = (k + j) % 4
            if shape == 0:
                return f'<div class="{name}"><p>{body}</p></div>'
            if shape == 1:
                return f'<section id="{name}-{j}"><ul>' + "".join(f"<li>{w}</li>" for w in body.split()) + "</ul></section>"
            if shape == 2:
                return f'<div class="x {name}-box"><a href="/{j}">{body}</a></div>'
            return f'<div role="{name}">{body}</div>'

        def comments(k: int = k, text=text) -> str:
            one = ('<article class="comment"><p>{}</p></article>', '<li class="comment"><p>{}</p></li>', '<div class="reply"><p>{}</p></div>')[k % 3]
            return '<section class="comments"><h3>' + text(2) + "</h3>" + "".join(one.format(text(6 + j * 5)) for j in range(1 + k % 4)) + "</section>"

        def menu(k: int = k, text=text) -> str:
            items = "".join(f'<li><a href="/{j}">{text(1 + j % 2)}</a></li>' for j in range(5))
            return (f"<nav><ul>{items}</ul></nav>", f'<div class="menu"><ul>{items}</ul></div>', f"<menu>{items}</menu>")[k % 3]

        paragraphs = 1 + k % 6
        body = f"<h1>{text(4, 'w')}</h1>"
        if k % 5 == 1:
            body = f"<header>{body}</header>"
        for j in range(paragraphs):
            line = f"{text(8 + (k * 7 + j) % 40, 'w')} <a href='/in'>{text(2, 'w')}</a> {text(3, 'w')}"
            body += f"<div>{line}</div>" if k % 9 == 4 else f"<p>{line}</p>"
            if j == paragraphs // 2:
                extra = k % 8
                if extra in (0, 4):
                    body += box(9 + extra, 5)
                elif extra == 2:
                    body += f"<aside>{text(9)}</aside>"
                elif extra == 3:
                    body += f"<form><label>{text(3)}</label><button>{text(1)}</button></form>"
                elif extra == 5:
                    body += f"<ul><li>{text(6, 'w')}</li><li>{text(5, 'w')}</li></ul>"
                elif extra == 6:
                    body += f"<h2>{text(3, 'w')}</h2><blockquote>{text(12, 'w')}</blockquote>"
                elif extra == 7:
                    body += f"<table><tr><td>{text(4, 'w')}</td><td>{text(3, 'w')}</td></tr></table><pre>{text(7, 'w')}</pre>"
        if k % 7 == 3:
            body += "<ul>" + "".join(f'<li><a href="/r{j}">{text(4, "w")}</a></li>' for j in range(3)) + "</ul>"
        name = MAIN_NAMES[k % len(MAIN_NAMES)]
        tail = comments()
        holder = k % 6
        if holder == 0:
            body = f"<article>{body}</article>{tail}"
        elif holder == 1:
            body = f'<main><div class="{name}">{body}</div></main>{tail}'
        elif holder == 2:
            body = f'<div class="{name}">{body}</div>{tail}'
        elif holder == 3:
            body = f'<article class="{name}">{body}{tail}</article>'
        elif holder == 4:
            body = f'<div id="{name}-area"><div>{body}</div></div>{tail}'
        else:
            body = f'<main role="main"><article>{body}</article>{tail}</main>'
        if k % 2:
            body = f'<div class="{PAGE_NAMES[(k // 2) % len(PAGE_NAMES)]}">{body}{f"<aside>{text(8)}</aside>" if k % 3 else box(5, 12)}</div>'
        head = f"<html><head><title>{text(3)}</title><style>p{{}}</style></head><body><header>{text(4)}</header>{menu()}{box(1, 4)}{box(2, 3 + k % 9)}"
        made.append((f"{head}{body}{box(3, 6)}<form><label>{text(2)}</label></form><footer><p>{text(6)}</p></footer></body></html>", "\n".join(main)))
    return made


_default: list[dict[str, float]] = []


def default_weights() -> dict[str, float]:
    if not _default:
        _default.append(learn(default_pages()))
    return _default[0]


def scored(page: str, weights: dict[str, float]) -> tuple[list[Token], list[float], list[bool]]:
    """(tokens, score of each in the scan, whether its words are left out)."""
    seen, elements = tokens(page)
    around = surroundings(elements)
    said = [(against(weights, a), sum(weights.get(x, 0.0) for x in a)) for a in around]
    constant, other, box = weights["constant"], weights["other tag"], weights.get("box", weights["other tag"])
    scores, out = [], []
    for t in seen:
        if t.tag:
            scores.append(weights.get(t.tag, other))
            out.append(True)
            continue
        no, all_ = said[t.element]
        place = constant + sum(weights.get(p, 0.0) for p in t.place)
        boxed = no < 0 and place + no < 0
        word = max(-MOST if no < 0 else LEAST, min(MOST, place + all_))
        scores.append((box if boxed else word * t.words) if t.words else 0.0)
        out.append(boxed)
    return seen, scores, out


def main_text(page: str, weights: dict[str, float] | None = None) -> str:
    """The blocks of the main region, each on one line."""
    seen, scores, out = scored(page, default_weights() if weights is None else weights)
    first, after = best_run(scores)
    lines: list[str] = []
    current, block = [], None
    for k in range(first, after):
        if out[k]:
            continue
        t = seen[k]
        if t.block != block:
            lines.append("".join(current))
            current, block = [], t.block
        current.append(t.text)
    lines.append("".join(current))
    flat = (_BLANK.sub(" ", x).strip() for x in lines)
    return "\n".join(x for x in flat if x)


def extract(pages: DataFrame, id_col: str = "page_id", html_col: str = "html", keep: tuple[str, ...] = ("url",), weights: dict[str, float] | None = None) -> DataFrame:
    """(id, kept columns, text) for every row of ``pages``."""
    weights = default_weights() if weights is None else weights
    picked = pages.select(F.col(id_col), *keep, F.coalesce(F.col(html_col).cast("string"), F.lit("")).alias("_html"))
    fields = [f"`{f.name}` {f.dataType.simpleString()}" for f in picked.schema.fields[:-1]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = pa.array([main_text(p, weights) for p in batch.column(batch.num_columns - 1).to_pylist()], pa.string())
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], texts], [*batch.schema.names[:-1], "text"])

    return picked.mapInArrow(run, ", ".join([*fields, "text string"]))


def texts(pages: DataFrame) -> DataFrame:
    """The contract's row per page."""
    return extract(pages).withColumn("n_chars", F.length("text").cast("long"))
