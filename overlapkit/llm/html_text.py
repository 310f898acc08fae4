"""Main text of web pages: flat text blocks, classified by a decision tree.

A page is read as a flat sequence of text blocks. A block is described by its number of words and
its link density and by those of the blocks before and after it. Where it stands (inside or outside the
page's article element, inside a navigation-like element, under a name such as `comments`, in a
heading) comes last and decides only what the numbers cannot. A decision tree, grown from the
blocks of generated labelled pages in several markup styles, keeps or drops it.
"""

from __future__ import annotations

import html
import random
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from overlapkit.llm.common import free_names, placed, places

# Element names by what they mean for text.
BLOCKS = set("address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hr html legend li main menu nav ol option p pre section select summary table tbody td tfoot th thead title tr ul".split())
RAW = set("script style textarea title".split())  # hold text, no elements
SKIPPED = RAW | set("noscript template svg math iframe object canvas".split())
CONTROLS = set("button select".split())  # no text of theirs is the page's
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
BOILER = set("nav footer aside form menu dialog head".split())
ROLES = set("navigation banner complementary contentinfo search form dialog alert menu menubar toolbar".split())
ARTICLE_HINTS = set("article content main post entry story articlebody maincontent".split())
BOILER_HINTS = set("ad ads advert adverts advertisement advertising banner breadcrumb breadcrumbs comment comments consent cookie cookies disqus footer header login masthead menu modal nav navbar navigation newsletter notice notices paywall popup promo promoted promotion related replies reply respond search share sharing sidebar signup skip social sponsor sponsored subscribe tags toolbar widget".split())

PIECE = re.compile(r"""<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']|"[^"]*"|'[^']*')*)>|<(/?)([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z)|[^<]+|<""", re.S)
HINT = re.compile(r"""\b(class|id|role|itemprop)\s*=\s*("[^"]*"|'[^']*'|[^\s>]+)""", re.I)


@dataclass
class Block:
    text: str
    words: int
    linked: int
    article: bool
    boiler: bool
    named: bool
    heading: bool

    @property
    def density(self) -> float:
        return self.linked / self.words if self.words else 0.0


@dataclass
class Open:
    """An open block element: whether it is the article, navigation-like, or named like boilerplate."""

    name: str
    article: bool
    boiler: bool
    named: bool


def _opened(name: str, attributes: str, inside: bool) -> Open:
    """Names on html and body say nothing about a block; inside the article a header is its own."""
    named = {k.lower(): set(re.split(r"[^a-z0-9]+", v.strip("\"'").lower())) for k, v in HINT.findall(attributes)} if name not in ("html", "body") else {}
    roles = named.pop("role", set())
    hints = set().union(*named.values()) if named else set()
    article = name in ("article", "main") or "main" in roles or "article" in roles or bool(hints & ARTICLE_HINTS and not hints & (BOILER_HINTS - {"header"}))
    boiler = name in BOILER or bool(roles & ROLES) or (name == "header" and not inside)
    bad = hints & BOILER_HINTS
    return Open(name, article, boiler and not article, bool(bad - {"header"} if inside or article else bad) and not article)


def _after_skipped(name: str, page: str, at: int) -> int:
    """Where reading goes on after the start tag of an element whose text is none of the page's.

    Left open, an element that holds elements is read as if the tag were not there, a title or text
    area ends at the next tag, and a script or style holds all that follows, as browsers have it.
    """
    stop = re.compile(f"</{name}(?![a-zA-Z0-9])[^>]*(?:>|\\Z)", re.I).search(page, at)
    if stop:
        return stop.end()
    if name in ("script", "style"):
        return len(page)
    if name in RAW:
        tag = page.find("<", at)
        return tag if tag >= 0 else len(page)
    return at


def blocks_of(page: str | None) -> list[Block]:
    """The text blocks of a page in order; references decoded, white space single, none empty."""
    out: list[Block] = []
    stack: list[Open] = []
    text: list[str] = []
    linked: list[str] = []
    link, heading, control = 0, False, ""

    def close() -> None:
        nonlocal text, linked
        joined = " ".join(html.unescape("".join(text)).split())
        if joined:
            in_links = len(html.unescape(" ".join(linked)).split())
            n = len(joined.split())
            out.append(Block(joined, n, min(n, in_links), any(x.article for x in stack), any(x.boiler for x in stack), any(x.named for x in stack), heading))
        text, linked = [], []

    page = page or ""
    at, end = 0, len(page)
    while at < end:
        m = PIECE.match(page, at)
        at = m.end()
        name = m[2] or m[5]
        if not name:
            if not control and not m[0].startswith("<!") and not m[0].startswith("<?"):
                text.append(m[0])
                if link:
                    linked.append(m[0])
            continue
        name, closing, attributes = name.lower(), bool(m[1] or m[4]), m[3] or m[6] or ""
        if name in SKIPPED:
            if not closing and not attributes.rstrip().endswith("/"):
                at = _after_skipped(name, page, at)
            continue
        if name in CONTROLS:
            control = "" if closing else name
            continue
        if control and not (control == "select" and name in ("option", "hr")):
            control = control if name not in BLOCKS else ""  # left open: it ends before the next block
        if name == "br":
            text.append("\n")
        elif name == "a":
            link = 0 if closing else 1
        elif name in BLOCKS and not control:
            close()
            link = 0
            if closing:
                depth = next((i for i in range(len(stack) - 1, -1, -1) if stack[i].name == name), None)
                if depth is not None:
                    del stack[depth:]
            elif name not in VOID:
                if name in ("p", "li", "tr", "td", "th", "dt", "dd", "option") and stack and stack[-1].name == name:
                    stack.pop()  # their end tags may be left out
                stack.append(_opened(name, attributes, any(x.article for x in stack)))
            heading = any(re.fullmatch("h[1-6]", x.name) for x in stack)
    close()
    return out


FEATURES = ("words", "density", "words_before", "density_before", "words_after", "density_after", "article", "boiler", "named", "heading")


def features_of(blocks: list[Block]) -> list[tuple]:
    """One row of FEATURES a block; article is 1 inside the page's article, -1 outside it, 0 on a page that marks none."""
    marked = any(b.article and not b.boiler and not b.named for b in blocks)
    size = [(0, 0.0), *((b.words, round(b.density, 4)) for b in blocks), (0, 0.0)]
    return [(*size[i + 1], *size[i], *size[i + 2], (1 if b.article else -1) if marked else 0, int(b.boiler), int(b.named), int(b.heading)) for i, b in enumerate(blocks)]


MAIN, OTHER = "lorem", "ipsum"  # words of the labelled pages: of the article, of all else


def labelled_page(rng: random.Random, style: str) -> str:
    """A made page whose article text consists of the word MAIN, all other text of OTHER.

    Styles: `elements` marks parts by elements, `names` by class names, `bare` only the article by its
    element, `plain` nothing at all, so that only words and link densities tell the parts apart.
    """

    def say(word: str, n: int, links: int = 0) -> str:
        n, links = max(1, n), min(links, max(1, n))
        return " ".join(filter(None, [" ".join([word] * (n - links)), f"<a href=x>{' '.join([word] * links)}</a>" if links else ""]))

    def part(kind: str, body: str) -> str:
        tag = {"menu": "nav", "foot": "footer", "side": "aside", "form": "form", "top": "header", "article": "article"}.get(kind, "section")
        if style == "elements" and kind in ("menu", "foot", "side", "form", "top", "article"):
            return f"<{tag}>{body}</{tag}>"
        if style == "bare" and kind == "article":
            return f"<article>{body}</article>"
        if style in ("names", "elements"):
            name = {"menu": "menu", "foot": "footer", "side": "sidebar", "form": "newsletter", "top": "banner", "article": "content", "note": "notice", "comment": "comments", "ad": "ad", "links": "related"}[kind]
            return f'<div class="{name}">{body}</div>'
        return f"<div>{body}</div>"

    def links(least: int, most: int, words: tuple[int, int]) -> str:
        items = [say(OTHER, n, n) for n in (rng.randint(*words) for _ in range(rng.randint(least, most)))]
        return "<ul>" + "".join(f"<li>{x}</li>" for x in items) + "</ul>"

    plain = style == "plain"
    article = [f"<h1>{say(MAIN, rng.randint(2, 14))}</h1>"]
    for i in range(rng.randint(3, 9)):
        kind = rng.random()
        if kind < 0.1:
            article.append(f"<h2>{say(MAIN, rng.randint(1, 8))}</h2>")
        # without marks a very short text is the article's only between longer ones
        n = rng.randint(24, 120) if plain and i in (0, 1) else rng.choice([rng.randint(1, 12), rng.randint(12, 40), rng.randint(40, 160)]) if not plain else rng.randint(14, 120)
        article.append(f"<p>{say(MAIN, n, rng.randint(0, n // 4) if rng.random() < 0.4 else 0)}</p>")
        if kind > 0.85 and not plain:
            article.append("<ul>" + "".join(f"<li>{say(MAIN, rng.randint(2, 12), rng.choice([0, 0, 1]))}</li>" for _ in range(rng.randint(2, 4))) + "</ul>")
        if 0.1 < kind < 0.25 and style in ("names", "elements"):  # inside the article, but not of it
            article.append(part(rng.choice(["ad", "note", "links", "comment"]), f"<p>{say(OTHER, rng.randint(1, 40), rng.choice([0, 0, 3]))}</p>"))
        if kind < 0.2 and not plain:  # a heading or line that is one link, before text of the article
            article += [f"<p>{say(MAIN, n := rng.randint(3, 14), n)}</p>", f"<p>{say(MAIN, rng.randint(10, 90))}</p>"]
    if plain:  # a last paragraph, often a short one before links or the end of the page
        article.append(f"<p>{say(MAIN, rng.randint(10, 60))}</p>")
    elif rng.random() < 0.3:  # links to share the article, at its end
        article.append(links(3, 5, (1, 2)))
    body = []
    if not plain or rng.random() < 0.7:
        body.append(part("top", f"<p>{say(OTHER, rng.randint(1, 4), 1)}</p>") if not plain or rng.random() < 0.5 else f"<p>{say(OTHER, rng.randint(1, 4))}</p>")
        body.append(part("menu", links(3, 8, (1, 3))))
    if not plain:
        body.append(part(rng.choice(["ad", "note"]), f"<p>{say(OTHER, rng.randint(3, 30), rng.choice([0, 0, 1]))}</p>"))
    body.append(part("article", "".join(article)))
    if rng.random() < 0.7:
        body.append(part("links", links(1, 5, (2, 9))))
    if not plain:
        if rng.random() < 0.5:
            body.append(part("comment", "".join(f"<p>{say(OTHER, 1)}</p><p>{say(OTHER, rng.randint(2, 80))}</p>" for _ in range(rng.randint(1, 3)))))
        body += [part("side", f"<h3>{say(OTHER, 2)}</h3><p>{say(OTHER, rng.randint(4, 40))}</p>" + links(2, 4, (2, 6))), part("form", f"<p>{say(OTHER, rng.randint(1, 6))}</p>")]
    if not plain or rng.random() < 0.6:
        foot = [links(2, 5, (1, 2)), f"<p>{say(OTHER, rng.randint(3, 12) if not plain else rng.randint(2, 7))}</p>", links(1, 3, (1, 3))]
        body.append(part("foot", "".join(foot[:rng.randint(1, 3)])))
    return f"<html><head><title>{OTHER}</title></head><body>{''.join(body)}</body></html>"


def labelled_table(pages: int = 16, seed: int = 5) -> list[tuple]:
    """The labelled table: one row a block of so many pages of each style (eight times as many plain ones), features and then 1 for main text, 0 for the rest.

    Blocks that look alike are one row, with the label of most of them.
    """
    rng, votes = random.Random(seed), {}
    for style, share in (("elements", 1), ("names", 1), ("bare", 1), ("plain", 8)):
        for _ in range(pages * share):
            blocks = blocks_of(labelled_page(rng, style))
            for b, row in zip(blocks, features_of(blocks)):
                votes.setdefault(row, []).append(MAIN in b.text)
    return [(*row, int(sum(v) * 2 >= len(v))) for row, v in votes.items()]


LABELLED = labelled_table()


def grow_tree(rows: list[tuple], max_depth: int = 24, least: int = 1):
    """CART by Gini impurity: nested (feature, threshold, low side, high side), or a class."""
    data = np.array(rows, float)
    x, y = data[:, :-1], data[:, -1]

    def grow(pick: np.ndarray, depth: int):
        share = y[pick].mean()
        if share in (0.0, 1.0) or depth == max_depth:
            return int(share >= 0.5)
        best = (share * (1 - share) * len(pick) - 1e-12, None)
        for f in range(x.shape[1]):  # ties go to words and densities
            order = pick[np.argsort(x[pick, f], kind="stable")]
            v, ones = x[order, f], np.cumsum(y[order])
            n = np.arange(1, len(order))
            low, high = ones[:-1] / n, (ones[-1] - ones[:-1]) / (len(order) - n)
            cost = low * (1 - low) * n + high * (1 - high) * (len(order) - n)
            cost[(v[1:] == v[:-1]) | (n < least) | (len(order) - n < least)] = np.inf
            if len(cost) and cost.min() < best[0] - 1e-9:
                i = int(cost.argmin())
                best = (cost[i], (f, float((v[i] + v[i + 1]) / 2), order[: i + 1], order[i + 1 :]))
        if best[1] is None:
            return int(share >= 0.5)
        f, cut, low, high = best[1]
        return (f, cut, grow(low, depth + 1), grow(high, depth + 1))

    return grow(np.arange(len(y)), 0)


def decide(tree, row: tuple) -> int:
    while not isinstance(tree, int):
        f, cut, low, high = tree
        tree = low if row[f] <= cut else high
    return tree


def extract_text(page: str | None, tree) -> str:
    """The blocks that the tree keeps, joined by one space; empty if there are none."""
    blocks = blocks_of(page)
    return " ".join(b.text for b, row in zip(blocks, features_of(blocks)) if decide(tree, row))


def extract(pages: DataFrame, html_col: str = "html", keep: tuple[str, ...] = ("page_id", "url"), labelled: list[tuple] | None = None) -> DataFrame:
    """keep columns, text (empty if none), n_chars.

    Null and empty html give an empty text, very long pages are read whole in one pass. Broken and
    cut-off markup is read as far as it goes. Ties do not arise; repeated rows and nulls in other columns
    give a row each; an empty table gives no rows. Columns outside keep are ignored whatever their names; a
    result whose name a kept column has gets an underscore at its end. One pass, no shuffle.
    """
    tree = grow_tree(labelled or LABELLED)
    names = [*keep, *free_names(keep, "text", "n_chars")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = [extract_text(t.as_py(), tree) for t in b.column(0)]
            yield pa.RecordBatch.from_arrays([*(b.column(1 + i) for i in range(len(keep))), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], places(len(keep) + 2))

    types = [*(pages.schema[c].dataType.simpleString() for c in keep), "string", "long"]
    source = pages.select(F.col(f"`{html_col}`").cast("string"), *[F.col(f"`{c}`") for c in keep]).toDF(*places(len(keep) + 1))
    return source.mapInArrow(run, placed(types)).toDF(*names)
