"""Main text of web pages: flat text blocks, described by their own and their neighbours' word count and link density and by
what the page itself says about the elements around them, are classified by a decision tree.

The tree is grown by Gini impurity on a small labelled table: the blocks of ``PAGES`` example pages drawn from a seeded
generator (``examples``), each marked as main text or not. Half of the pages have neither telling elements nor telling names, so that
there only word counts, link densities and neighbours can decide; elements and names are features like others. The tree is fitted once on the driver and travels as
nested tuples.

Defined cases: null or empty html, or html without text, gives the empty text; markup cut off at any point is read as far as it goes; character
references are decoded (broken ones stay as they are); all white space inside a block becomes one space; very long pages are
read whole; repeated rows are read each; an empty table gives an empty result; further columns of the input are ignored.
"""

from __future__ import annotations

import html
import random
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

_MARKUP = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[(.*?)(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*+)>|<(/?)([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z)", re.S)
_COUNTED = re.compile(r"\w\S*")  # marks between links are no words
_ATTRIBUTE = re.compile(r"""([^\s=/"'>]+)\s*(?:=\s*("[^"]*"|'[^']*'|[^\s>]+))?""")

# Elements by their role in a page.
BLOCKS = frozenset("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol optgroup option p pre section summary table tbody td tfoot th thead tr ul".split())
UNSEEN = frozenset("script style title template noscript textarea select button svg math iframe object canvas audio video".split())
RAW = frozenset("script style title textarea iframe".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
ASIDE = frozenset("nav footer aside form menu dialog".split())
BODY = frozenset("article main".split())
ASIDE_ROLES = frozenset("navigation banner contentinfo complementary search form menu menubar dialog alert".split())
ASIDE_NAMES = frozenset("ad ads adv advert adverts advertisement advertising sponsor sponsored promo promotion banner sidebar side aside menu nav navbar navigation breadcrumb breadcrumbs footer foot header masthead topbar cookie cookies consent notice notices alert gdpr popup modal overlay comment comments reply replies disqus discussion respond share sharing social related recommended recommendations more newsletter subscribe signup login widget widgets tags pagination pager search toolbar copyright legal disclaimer feedback rating".split())
NEGATIONS = frozenset("with has no without is".split())
BODY_NAMES = frozenset("article content post entry story main body text page".split())

_CLOSES = {"li": ("ul", "ol", "menu"), "dt": ("dl",), "dd": ("dl",), "tr": ("table",), "td": ("tr", "table"), "th": ("tr", "table"), "option": ("select",)}


def _zone(tag: str, attributes: str, inside_body: bool) -> tuple[int, int, bool | None]:
    """What an element says about its text by what it is, and by its names: 1 main, -1 aside, 0 nothing; and the label of an example."""
    zone = -1 if tag in ASIDE or tag == "header" and not inside_body else 1 if tag in BODY else 0
    named, label = 0, None
    if attributes and not attributes.isspace():
        for name, value in _ATTRIBUTE.findall(attributes):
            name, value = name.lower(), value.strip("\"'")
            if name in ("class", "id"):
                for word in value.split():
                    parts = re.split(r"[^a-z]+", re.sub(r"([a-z])([A-Z])", r"\1-\2", word).lower())
                    if parts[0] in NEGATIONS or tag in ("body", "html"):
                        continue
                    if not ASIDE_NAMES.isdisjoint(parts):
                        named = -1
                    elif named == 0 and not BODY_NAMES.isdisjoint(parts):
                        named = 1
            elif name == "role":
                zone = -1 if value.lower() in ASIDE_ROLES else 1 if value.lower() in ("main", "article") else zone
            elif name in ("hidden", "aria-hidden") and value.lower() != "false":
                zone = -1
            elif name == "data-main":
                label = value != "0"
    return zone, named, label


class Block:
    __slots__ = ("text", "words", "linked", "aside", "body", "named_aside", "named_body", "heading", "item", "label")


def blocks(page: str) -> list[Block]:
    """The text blocks of a page in order."""
    out: list[Block] = []
    stack: list[tuple[str, int, int, bool | None]] = []
    state = {"aside": 0, "body": 0, "named_aside": 0, "named_body": 0, "link": 0, "unseen": 0}
    pieces: list[str] = []
    linked: list[str] = []

    def enter(tag: str, zone: int, named: int, label: bool | None) -> None:
        stack.append((tag, zone, named, label))
        state["aside"] += zone < 0
        state["body"] += zone > 0
        state["named_aside"] += named < 0
        state["named_body"] += named > 0
        state["link"] += tag == "a"
        state["unseen"] += tag in UNSEEN

    def leave(depth: int) -> None:
        while len(stack) > depth:
            tag, zone, named, _ = stack.pop()
            state["aside"] -= zone < 0
            state["body"] -= zone > 0
            state["named_aside"] -= named < 0
            state["named_body"] -= named > 0
            state["link"] -= tag == "a"
            state["unseen"] -= tag in UNSEEN

    def flush() -> None:
        text = " ".join("".join(pieces).split())
        if text:
            b = Block()
            b.text, b.words = text, len(_COUNTED.findall(text))
            b.linked = len(_COUNTED.findall(" ".join(linked)))
            for k in ("aside", "body", "named_aside", "named_body"):
                setattr(b, k, state[k] > 0)
            b.heading = any(x[0] in HEADINGS for x in stack)
            b.item = any(x[0] in ("li", "td", "th", "dt", "dd") for x in stack)
            b.label = next((x[3] for x in reversed(stack) if x[3] is not None), None)
            out.append(b)
        pieces.clear()
        linked.clear()

    def say(text: str) -> None:
        if text and not state["unseen"]:
            text = html.unescape(text) if "&" in text else text
            pieces.append(text)
            if state["link"]:
                linked.append(text)

    at = 0
    while found := _MARKUP.search(page, at):
        say(page[at : found.start()])
        at = found.end()
        cdata, close, tag, attributes, close2, tag2, attributes2 = found.groups()
        if cdata is not None:
            say(cdata)
        tag = (tag or tag2 or "").lower()
        if not tag:
            continue
        if close or close2:
            if tag in BLOCKS:
                flush()
            for depth in range(len(stack) - 1, -1, -1):
                if stack[depth][0] == tag:
                    leave(depth)
                    break
            continue
        if tag == "br":
            say(" ")
            continue
        if tag in BLOCKS:
            flush()
            for depth in range(len(stack) - 1, -1, -1):
                if stack[depth][0] == "p":
                    leave(depth)
                    break
                if stack[depth][0] in BLOCKS:
                    break
            if tag in _CLOSES:
                for depth in range(len(stack) - 1, -1, -1):
                    if stack[depth][0] in _CLOSES[tag]:
                        break
                    if stack[depth][0] == tag or {stack[depth][0], tag} <= {"dt", "dd"} or {stack[depth][0], tag} <= {"td", "th"}:
                        leave(depth)
                        break
        if tag in VOID:
            continue
        text_attributes = attributes if attributes is not None else attributes2 or ""
        if tag in RAW:
            end = re.compile(rf"</{tag}(?=[\s/>])", re.I).search(page, at)
            if end:
                stop = page.find(">", end.end())
                at = len(page) if stop < 0 else stop + 1
            else:
                at = len(page)
            continue
        enter(tag, *_zone(tag, text_attributes, state["body"] + state["named_body"] > 0))
    say(page[at:])
    flush()
    return out


FEATURES = ("words", "link density", "words before", "link density before", "words after", "link density after", "aside", "body", "named aside", "named body", "heading", "item", "body on page")


def describe(found: list[Block]) -> np.ndarray:
    """A row of ``FEATURES`` for each block."""
    n = len(found)
    words = np.array([b.words for b in found], float)
    density = np.array([b.linked / max(1, b.words) for b in found], float)
    edge = lambda x, k: np.concatenate([x[1:], [0.0]]) if k > 0 else np.concatenate([[0.0], x[:-1]])
    flags = [np.array([getattr(b, k) for b in found], float) for k in ("aside", "body", "named_aside", "named_body", "heading", "item")]
    any_body = np.full(n, float(any((b.body or b.named_body) and not b.aside and not b.named_aside for b in found)))
    return np.stack([words, density, edge(words, -1), edge(density, -1), edge(words, 1), edge(density, 1), *flags, any_body], axis=1)


#: Pages of the labelled table, and the seed they are drawn with.
PAGES, SEED = 240, 20


def examples(pages: int = PAGES, seed: int = SEED) -> list[str]:
    """The labelled pages; ``data-main`` marks what is main text (1) or not (0) from there down."""
    rng = random.Random(seed)
    syllables = ("ba", "ren", "to", "lis", "ku", "mo", "van", "e", "sti", "or", "pel", "ün", "ga", "do")

    def said(low: int, high: int | None = None) -> str:
        return " ".join("".join(rng.choices(syllables, k=rng.randint(1, 4))) for _ in range(rng.randint(low, high or low)))

    def links(n: int) -> list[str]:
        return [f'<a href="/{i}">{said(1, 4)}</a>' for i in range(n)]

    def menu(n: int) -> str:
        found = links(n)
        return rng.choice([f"<ul><li>{'</li><li>'.join(found)}</li></ul>", f"<div>{' | '.join(found)}</div>", "".join(f"<div>{x}</div>" for x in found), f"<p>{said(1, 2)}</p><div>{' '.join(found)}</div>"])

    def body(free: bool = False) -> str:
        """A title, long paragraphs, and among them paragraphs of any length, lists and quotations; ``free`` ones may be short throughout
        or hold little but links."""
        if free:
            parts = [rng.choice([f"<p>{said(1, 4)}</p>", f"<p>{said(1, 60)}</p>", f"<p>{' '.join(links(2))}</p>", f"<p>{said(1, 5)} {links(1)[0]}</p>"]) for _ in range(rng.randint(1, 6))]
            return f"<h1>{said(1, 9)}</h1>" + "".join(parts)
        parts = [f"<p>{said(15, 120)}</p>"]
        for _ in range(rng.randint(1, 9)):
            parts.append(rng.choice([f"<p>{said(1, 160)}</p>", f"<p>{said(15, 90)}</p>", f"<h2>{said(1, 8)}</h2><p>{said(12, 80)}</p>", f"<p>{said(10, 40)} {links(1)[0]} {said(10, 40)}</p>", f"<ul><li>{said(4, 18)}</li><li>{said(4, 18)}</li><li>{said(4, 18)}</li></ul>", f"<blockquote>{said(8, 40)}</blockquote>", f"<p>{said(1, 12)}</p>"]))
        return "".join([rng.choice([f"<h1>{said(2, 12)}</h1>", f"<h2>{said(2, 12)}</h2>", ""]), *parts, f"<p>{said(12, 120)}</p>"])

    def around(what: str, kind: str) -> str:
        """Boilerplate with an element or a name that tells it, or with neither."""
        element = {"menu": "nav", "side": "aside", "foot": "footer", "form": "form", "head": "header"}.get(kind, "section")
        name = rng.choice({"menu": ["menu", "main-nav", "topNav", "breadcrumbs"], "side": ["sidebar", "right-sidebar", "related", "widget-area"], "foot": ["footer", "site-footer", "copyright"], "form": ["newsletter", "subscribe", "search"], "head": ["header", "masthead", "top-banner"], "ad": ["ad", "advert", "sponsored", "promo-box"], "notice": ["cookie-notice", "gdpr", "notice"], "talk": ["comments", "reader-comments", "disqus"]}[kind])
        return f"<{element} data-main=0>{what}</{element}>" if rng.random() < 0.5 and element != "section" else f'<div class="{name}" data-main=0>{what}</div>' if rng.random() < 0.7 else f'<section id="{name}" data-main=0>{what}</section>'

    made = []
    for n in range(pages):
        few, some = menu(rng.randint(3, 9)), menu(rng.randint(2, 6))
        foot = rng.choice([f"<p>{said(2, 9)}</p>", f"<div>&copy; {said(1, 7)}</div><div>{' '.join(links(3))}</div>", f"<div>{said(1, 3)} {' '.join(links(2))}</div>", f"<div>{' '.join(links(4))}</div><p>{said(2, 8)}</p>"])
        if n % 2:
            lead = rng.choice(["", f"<div>{said(1, 6)}</div>", f"<div>{said(3, 8)} {' '.join(links(2))}</div>"])
            tail = rng.choice([f"<div>{said(1, 3)}</div>{some}", some, ""])
            made.append(f"<html><body><div data-main=0>{lead}{few}</div><div data-main=1>{body()}</div><div data-main=0>{tail}{foot}</div></body></html>" if n % 10 > 1 else f"<body><div data-main=1>{body()}</div></body>" if n % 20 > 10 else f"<body><p data-main=1>{said(1, 60)}</p></body>")
            continue
        told = rng.random() < 0.8
        main = body(told and rng.random() < 0.6)
        inner = main + (around(f"<p>{said(3, 40)}</p>", "ad") + f"<p>{said(1, 60)}</p>" if rng.random() < 0.4 else "") + (around(f"<h3>{said(1, 3)}</h3><p>{said(5, 60)}</p><p>{said(1, 50)}</p>", "talk") if rng.random() < 0.4 else "")
        main = f"<div data-main=1>{inner}</div>" if not told else rng.choice([f"<article data-main=1>{inner}</article>", f"<main data-main=1>{inner}</main>", f'<div class="content" data-main=1>{inner}</div>', f'<div class="post-body has-sidebar" data-main=1>{inner}</div>', f'<div id="main" data-main=1><header>{said(2, 9)}</header>{inner}</div>'])
        before = [around(few, "menu"), around(f"<p>{said(3, 30)}</p>", "ad"), around(f"<p>{said(4, 40)}</p>", "notice"), around(f"<p>{said(1, 20)}</p>", "head")]
        after = [around(f"<h3>{said(1, 3)}</h3><p>{said(3, 60)}</p>{some}", "side"), around(f"<p>{said(3, 60)}</p><p>{said(1, 40)}</p>", "talk"), around(f"<label>{said(1, 3)}</label><p>{said(2, 30)}</p>", "form"), around(foot, "foot")]
        if told:  # where the main part is told, what stands outside needs no name
            before.append(f"<div data-main=0><p>{said(2, 50)}</p></div>")
            after.insert(0, f"<p data-main=0>{said(2, 50)}</p>")
        kept = lambda x: "".join(y for y in x if rng.random() < 0.7)
        made.append(f"<html><head><title>{said(2, 9)}</title></head><body>{kept(before)}{main}{kept(after)}</body></html>")
    return made


def labelled_table(pages: list[str] | None = None) -> tuple[np.ndarray, np.ndarray]:
    rows, labels = [], []
    for page in examples() if pages is None else pages:
        found = blocks(page)
        rows.append(describe(found))
        labels += [bool(b.label) for b in found]
    return np.concatenate(rows), np.array(labels)


def grow(x: np.ndarray, y: np.ndarray, depth: int = 16, least: int = 6):
    """A decision tree as nested ``(feature, limit, below, above)``; leaves are True or False."""
    share = y.mean()
    best = None
    if depth and 0 < share < 1:
        for j in range(x.shape[1]):
            order = np.argsort(x[:, j], kind="stable")
            v, t = x[order, j], np.cumsum(y[order])
            for i in np.flatnonzero(v[1:] > v[:-1]) + 1:
                if least <= i <= len(y) - least:
                    p, q = t[i - 1] / i, (t[-1] - t[i - 1]) / (len(y) - i)
                    cost = i * p * (1 - p) + (len(y) - i) * q * (1 - q)
                    if best is None or cost < best[0] - 1e-12:
                        best = (cost, j, (v[i] + v[i - 1]) / 2)
    if best is None or best[0] > len(y) * share * (1 - share) - 1e-9:
        return bool(share >= 0.5)
    _, j, limit = best
    low = x[:, j] <= limit
    return j, float(limit), grow(x[low], y[low], depth - 1, least), grow(x[~low], y[~low], depth - 1, least)


def features_used(tree) -> dict[str, int]:
    """How often each feature splits."""
    if not isinstance(tree, tuple):
        return {}
    out = {FEATURES[tree[0]]: 1}
    for side in tree[2:]:
        for name, n in features_used(side).items():
            out[name] = out.get(name, 0) + n
    return out


def decide(tree, row) -> bool:
    while isinstance(tree, tuple):
        j, limit, below, above = tree
        tree = below if row[j] <= limit else above
    return tree


def main_text(page: str | None, tree) -> str:
    found = blocks(page or "")
    if not found:
        return ""
    return "\n".join(b.text for b, row in zip(found, describe(found).tolist(), strict=True) if decide(tree, row))


def extract(pages: DataFrame) -> DataFrame:
    """``page_id, url, text, n_chars`` for every row of ``pages`` (``page_id, url, html``)."""
    tree = grow(*labelled_table())

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 500):
                part = batch.slice(at, 500)
                texts = [main_text(h.as_py(), tree) for h in part.column("html")]
                yield pa.RecordBatch.from_arrays([part.column("page_id"), part.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return pages.select("page_id", "url", "html").mapInArrow(read, "page_id long, url string, text string, n_chars long")
