"""Main text of web pages from boosted trees over DOM nodes, with decoding that keeps ancestors and descendants consistent.

A tolerant parser builds the element tree with the implied ends of HTML. Every element gets features: its tag,
tokens of its attributes, depth, place among siblings, and densities of text, links and punctuation of its
subtree. Trees give each element a probability of belonging to the main text. Decoding goes over the tree once
from the leaves up: an element is either boilerplate with all that is in it, or it is left open and its children
are decided on their own; the choice with the larger summed log-likelihood wins. So nothing inside boilerplate
can come out as content. The trees are trained here on generated pages (`training_pages`), with a fixed seed.
"""

from __future__ import annotations

import html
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

from . import trees
from .common import ship_package

VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe template xmp noembed noframes".split())
#: Elements that never hold main text, whatever the trees say.
NEVER = frozenset("head script style noscript template iframe object svg canvas math select option textarea button input nav title".split())
#: A form that holds a smaller share of the page's text than this never holds main text; larger ones, such as those around whole pages, are up to the trees.
FORM_SHARE = 0.5
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
ENDS_P = BLOCKS - {"html", "body", "caption", "td", "th", "tr", "tbody", "thead", "tfoot", "li", "dd", "dt", "summary", "legend"} | {"li", "dd", "dt"}
#: A start tag of the first kind ends an open element of the second, up to an element of the third.
IMPLIED = {
    "li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "tr": ({"tr", "td", "th"}, {"table", "tbody", "thead", "tfoot"}), "td": ({"td", "th"}, {"tr", "table"}),
    "th": ({"td", "th"}, {"tr", "table"}), "option": ({"option"}, {"select"}), "tbody": ({"thead", "tbody", "tr", "td", "th"}, {"table"}),
}
#: Attributes as a page's reader takes them: a quote opens a value only after an equals sign, and only if another one closes it; otherwise it is a letter like others.
_ONE = r"[^\s/>][^\s/>=]*+(?:\s*+=(?:\s*+(?:\"[^\"]*+\"|'[^']*+'|[^\s>\"'][^\s>]*+))?)?+"
_TOKEN = re.compile(rf"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*+>?|</?[a-zA-Z][^\s/>]*+(?:[\s/]++|{_ONE})*+>?", re.S)
_NAME = re.compile(r"</?([a-zA-Z][^\s/>]*)")
_ATTRIBUTE = re.compile(r"([^\s/>][^\s/>=]*+)(?:\s*+=\s*+(\"[^\"]*+\"|'[^']*+'|[^\s>\"'][^\s>]*+))?")
_RAW_END = {t: re.compile(rf"</{t}(?=[\s/>]|\Z)", re.I | re.A) for t in sorted(RAW)}
_SPACE = re.compile(r"[ \t\n\r\x0b\x0c]+")
#: Tokens of class, id, role and aria-label names that speak against and for main text, fixed values.
AGAINST = tuple(
    "ad ads advert adverts advertisement banner sponsor sponsored promo promotion nav navbar navigation menu breadcrumb breadcrumbs sidebar side aside footer foot header masthead topbar cookie cookies consent gdpr notice alert popup modal overlay subscribe subscription newsletter signup login share sharing social related recommended recommendations comment comments reply replies disqus discussion respond widget toolbar pagination pager search form copyright legal disclaimer tags complementary contentinfo".split()
)
FOR = tuple("article content main post entry story body text paragraph prose blog news page".split())
TAGS = ("article", "main", "section", "div", "p", "h1", "h2", "h3", "ul", "ol", "li", "a", "b", "span", "table", "td", "blockquote", "pre", "header", "footer", "aside", "nav", "form", "figure", "figcaption", "body", "html", "img", "label")
FEATURES = (
    *(f"tag_{t}" for t in TAGS), "against", "for", "above_against", "above_for", "in_article", "in_aside", "in_footer", "in_header", "in_form", "depth", "children", "place", "place_from_end", "text", "own_text", "words", "link_share", "text_per_tag", "sentences",
    "commas", "mean_word", "sibling_text", "sibling_links", "same_tag_siblings", "paragraphs", "share_of_page", "short", "copyright", "controls",
)


@dataclass
class Node:
    tag: str
    up: "Node | None" = None
    attributes: dict[str, str] = field(default_factory=dict)
    inside: list = field(default_factory=list)  # nodes and texts in order
    place: int = 0


def attributes_of(tag: str, name_end: int) -> dict[str, str]:
    found: dict[str, str] = {}
    for name, value in _ATTRIBUTE.findall(tag, name_end, len(tag) - tag.endswith(">")):
        if value[:1] in "\"'" and value:
            value = value[1:-1]
        found.setdefault(name.lower(), html.unescape(value))
    return found


def parse(page: str) -> Node:
    """The element tree of a page. End tags without a start are passed over; what is open at the end is closed."""
    root = at = Node("#root")
    pos = 0

    def text(piece: str) -> None:
        if piece:
            at.inside.append(html.unescape(piece))

    def close(names: set | frozenset, stops: set | frozenset) -> None:
        nonlocal at
        x = at
        while x is not root and x.tag not in stops:
            if x.tag in names:
                at = x.up
                x = at
            else:
                x = x.up

    while m := _TOKEN.search(page, pos):
        text(page[pos : m.start()])
        token, pos = m.group(), m.end()
        if token[1] in "!?":
            if token.startswith("<![CDATA["):
                at.inside.append(token[9:-3])
            continue
        named = _NAME.match(token)
        tag = named.group(1).lower()
        if token[1] == "/":
            if tag == "br":
                at.inside.append(Node("br", at))
                continue
            x = at
            while x is not root and x.tag != tag:
                # An end tag doesn't reach out of the block that encloses it if it is an inline one's.
                if tag not in BLOCKS and x.tag in BLOCKS:
                    x = root
                    break
                x = x.up
            if x is not root:
                at = x.up
            continue
        if tag in ENDS_P:
            close({"p"}, BLOCKS - {"p"})
        if tag in IMPLIED:
            close(*IMPLIED[tag])
        node = Node(tag, at, attributes_of(token, named.end()), place=len(at.inside))
        at.inside.append(node)
        if tag in RAW:
            end = _RAW_END[tag].search(page, pos)
            stop = end.start() if end else len(page)
            node.inside.append(page[pos:stop] if tag not in ("title", "textarea") else html.unescape(page[pos:stop]))
            close_at = page.find(">", stop)
            pos = close_at + 1 if end and close_at >= 0 else len(page)
        elif tag not in VOID and not token.endswith("/>"):
            at = node
    text(page[pos:])
    return root


def name_tokens(node: Node) -> set[str]:
    a = node.attributes
    if not a:
        return set()
    return set(re.findall(r"[a-z]+", re.sub(r"([a-z])([A-Z])", r"\1 \2", " ".join((a.get("class", ""), a.get("id", ""), a.get("role", ""), a.get("aria-label", "")))).lower()))


_AGAINST, _FOR = frozenset(AGAINST), frozenset(FOR)
_INLINE = frozenset("a abbr b bdi bdo big cite code data del dfn em font i ins kbd label mark q s samp small span strike strong sub sup time tt u var img br wbr".split())


@dataclass
class Measured:
    """Sums over the subtree of a node."""

    node: Node
    up: int
    text: int = 0
    own: int = 0
    words: int = 0
    link: int = 0
    tags: int = 1
    stops: int = 0
    commas: int = 0
    paragraphs: int = 0
    controls: int = 0
    copyright: int = 0
    depth: int = 0
    kids: list[int] = field(default_factory=list)


def measured(root: Node) -> list[Measured]:
    """All elements but inline ones, in page order, parents first. Inline elements count into their block."""
    found: list[Measured] = []
    todo: list[tuple[Node, int, bool]] = [(root, -1, False)]
    while todo:
        node, up, linked = todo.pop()
        linked = linked or node.tag == "a"
        # Inline elements count to the block around; one that holds a block is a node of its own.
        if node.tag in _INLINE and not any(isinstance(x, Node) and x.tag in BLOCKS for x in node.inside):
            me = up
            found[me].tags += 1
        else:
            me = len(found)
            found.append(Measured(node, up, depth=found[up].depth + 1 if up >= 0 else 0))
            if up >= 0:
                found[up].kids.append(me)
        own = found[me]
        if node.tag in NEVER and node.tag != "nav":
            own.controls += node.tag in ("button", "input", "select", "textarea")
            continue
        for x in node.inside:
            if isinstance(x, str):
                n = len(x) - x.count(" ") if not x.isspace() else 0
                own.own += n
                own.text += n
                own.words += len(x.split())
                own.link += n * linked
                own.stops += x.count(". ") + x.count(".\n") + x.rstrip().endswith((".", "!", "?"))
                own.commas += x.count(",")
                own.copyright += "©" in x or "All rights" in x
        todo += [(x, me, linked) for x in reversed(node.inside) if isinstance(x, Node)]
        own.paragraphs += node.tag == "p"
    for i in range(len(found) - 1, 0, -1):
        a, b = found[found[i].up], found[i]
        for k in ("text", "words", "link", "tags", "stops", "commas", "paragraphs", "controls", "copyright"):
            setattr(a, k, getattr(a, k) + getattr(b, k))
    return found


def features_of(nodes: list[Measured]) -> np.ndarray:
    out = np.zeros((len(nodes), len(FEATURES)))
    if not nodes:
        return out
    total = max(1, nodes[0].text)
    above: list[tuple[bool, bool, bool, bool, bool, bool, bool]] = []
    base = len(TAGS)
    place = {j: k for m in nodes for k, j in enumerate(m.kids)}
    tags = [Counter(nodes[j].node.tag for j in m.kids) for m in nodes]
    for i, m in enumerate(nodes):
        names, tag = name_tokens(m.node), m.node.tag
        bad, good = bool(names & _AGAINST), bool(names & _FOR)
        before = above[m.up] if m.up >= 0 else (False,) * 7
        above.append((before[0] or bad, before[1] or good, before[2] or tag in ("article", "main"), before[3] or tag in ("aside", "nav"), before[4] or tag == "footer", before[5] or tag == "header", before[6] or tag == "form"))
        if tag in TAGS:
            out[i, TAGS.index(tag)] = 1
        if m.up >= 0:
            family = nodes[m.up].kids
            k, n = place[i], len(family)
            near = [nodes[j] for j in family[max(0, k - 1) : k] + family[k + 1 : k + 2]]
            alike = tags[m.up][tag]
        else:
            k, n, near, alike = 0, 1, [], 1
        words = max(1, m.words)
        out[i, base:] = (
            bad, good, *before, m.depth, len(m.kids), k, n - 1 - k, np.log1p(m.text), np.log1p(m.own), np.log1p(m.words), m.link / max(1, m.text), m.text / m.tags, m.stops / words, m.commas / words, m.text / words,
            np.log1p(sum(x.text for x in near)), sum(x.link for x in near) / max(1, sum(x.text for x in near)), alike, m.paragraphs, m.text / total, m.words < 5, m.copyright > 0, m.controls,
        )
    return out


def decode(nodes: list[Measured], p: np.ndarray) -> np.ndarray:
    """Which nodes are boilerplate with all inside. Log-likelihoods count by the own text of nodes, so empty wrappers weigh little."""
    p = np.clip(p, 1e-4, 1 - 1e-4)
    weight = np.array([1.0 + min(m.own, 20) / 10 for m in nodes])
    yes, no = weight * np.log(p), weight * np.log(1 - p)
    drop, keep = no.copy(), yes.copy()
    for i in range(len(nodes) - 1, 0, -1):
        up = nodes[i].up
        drop[up] += drop[i]
        keep[up] += max(drop[i], keep[i])
    gone, total = np.zeros(len(nodes), dtype=bool), max(1, nodes[0].text if nodes else 0)
    for i, m in enumerate(nodes):
        gone[i] = (m.up >= 0 and gone[m.up]) or m.node.tag in NEVER or (m.node.tag == "form" and m.text < FORM_SHARE * total) or (i > 0 and drop[i] > keep[i])
    return gone


def blocks_of(root: Node, gone: set[int]) -> list[str]:
    """Texts of the blocks that stay, in page order, white space made one space."""
    out: list[str] = []
    held: list[str] = []

    def end() -> None:
        line = _SPACE.sub(" ", "".join(held)).strip(" ")
        if line:
            out.append(line)
        held.clear()

    todo: list = [root]
    while todo:
        x = todo.pop()
        if x is None:
            end()
        elif isinstance(x, str):
            held.append(x)
        elif id(x) in gone or x.tag in NEVER:
            if x.tag in BLOCKS:
                end()
        elif x.tag in ("br", "wbr", "img"):
            held.append(" " * (x.tag == "br"))
        else:
            block = x.tag in BLOCKS
            if block:
                end()
                todo.append(None)
            todo += reversed(x.inside)
    end()
    return out


def main_texts(pages: list[str | None], model: trees.Boosted, step: int = 200) -> list[str]:
    """The main text of each page, blocks joined by newlines; empty of a null or empty page. Pages of a step share a pass through the trees."""
    out: list[str] = []
    for at in range(0, len(pages), step):
        roots = [parse(p or "") for p in pages[at : at + step]]
        nodes = [measured(r) for r in roots]
        p = model.probability(np.concatenate([features_of(n) for n in nodes]))
        begin = 0
        for root, own in zip(roots, nodes, strict=True):
            gone = decode(own, p[begin : begin + len(own)])
            begin += len(own)
            out.append("\n".join(blocks_of(root, {id(m.node) for m, g in zip(own, gone, strict=True) if g})))
    return out


def training_pages(n: int, seed: int = 11) -> Iterator[str]:
    """Pages of many layouts, main parts between x-main tags: articles in various containers among menus, notices, adverts, forms, lists of links and comments."""
    rng = random.Random(seed)
    letters = "etaoinshrdlu"

    def word() -> str:
        return "".join(rng.choices(letters, k=rng.randint(1, 9)))

    def prose(least: int, most: int) -> str:
        return " ".join(" ".join(word() for _ in range(rng.randint(3, 14))).capitalize() + rng.choice([".", ".", ".", "!", ""]) for _ in range(rng.randint(least, most)))

    def link(k: int = 1) -> str:
        return f'<a href="/{word()}">{" ".join(word() for _ in range(rng.randint(1, k + 1)))}</a>'

    def links() -> str:
        return "<ul>" + "".join(f"<li>{link()}{rng.choice(['</li>', ''])}" for _ in range(rng.randint(2, 9))) + "</ul>"

    def named(tag: str, *names: str) -> str:
        own = rng.choice(names)
        return f'<{tag} {rng.choice(["class", "class", "id"])}="{own}{rng.choice(["", "", "-1", " box", "-wrap"])}">'

    def junk() -> str:
        kind = rng.randrange(12)
        if kind == 0:
            return f"<nav>{links()}</nav>"
        if kind == 1:
            return f"{named('div', 'ad', 'ads', 'advert', 'banner', 'sponsored', 'promo')}{prose(1, 2)}</div>"
        if kind == 2:
            return f"<aside{rng.choice(['', ' class=sidebar'])}><h3>{word()}</h3>{rng.choice([links(), f'<p>{prose(1, 3)}</p>'])}</aside>"
        if kind == 3:
            return f"{named('div', 'cookie-notice', 'cookie', 'consent', 'notice', 'gdpr-banner', 'alert')}<p>{prose(1, 3)}</p><button>{word()}</button></div>"
        if kind == 4:
            return f'<form action="/{word()}"><label>{word()}</label><input name=q><button>{word()}</button>{rng.choice(["", prose(1, 1)])}</form>'
        if kind == 5:
            return f"{named(rng.choice(['div', 'section']), 'comments', 'comment-list', 'replies', 'discussion', 'disqus')}<h3>{word()}</h3>" + "".join(f"<{t}>{prose(1, 4)}</{t}>" for t in ["p", "div", "li"][: rng.randint(1, 3)] for _ in range(rng.randint(1, 4))) + rng.choice(["</div>", "</section>"])
        if kind == 6:
            return f"{named('div', 'related', 'recommended', 'share', 'social', 'widget', 'tags', 'pagination')}{links()}</div>"
        if kind == 7:
            return f"<header><h1>{word()}</h1>{rng.choice([links(), f'<p>{prose(1, 1)}</p>'])}</header>"
        if kind == 8:
            return f"{named('div', 'sidebar', 'side', 'widget-area')}<p>{prose(1, 4)}</p>{links()}</div>"
        if kind == 9:
            return f"{named('div', 'newsletter', 'subscribe', 'login', 'popup', 'modal')}<p>{prose(1, 2)}</p></div>"
        if kind == 10:
            return f"<!-- {prose(1, 1)} --><script>var a='<p>';{word()}()</script><style>p{{margin:0}}</style>"
        return f"<footer>&copy; {word()}.example &middot; {prose(1, 3)}{rng.choice(['', links()])}</footer>"

    def body() -> str:
        parts = []
        if rng.random() < 0.9:
            parts.append(f"<h1>{prose(1, 1)}</h1>")
        for _ in range(rng.randint(1, 12)):
            kind = rng.random()
            if kind < 0.75:
                inner = prose(1, 6) if rng.random() < 0.9 else word() + "."
                if rng.random() < 0.15:
                    inner = f"<b>{inner}<br>"
                    parts.append(f"<p>{inner}")
                    continue
                if rng.random() < 0.2:
                    inner += " " + link(3) + " " + word()
                parts.append(f"<p>{inner}{rng.choice(['</p>', '</p>', ''])}")
            elif kind < 0.82:
                parts.append(f"<h2>{prose(1, 1)}</h2>")
            elif kind < 0.88:
                parts.append("<ul>" + "".join(f"<li>{prose(1, 2)}</li>" for _ in range(rng.randint(1, 5))) + "</ul>")
            elif kind < 0.92:
                parts.append(f"<blockquote><p>{prose(1, 3)}</p></blockquote>")
            elif kind < 0.95:
                parts.append("<table>" + "".join(f"<tr><td>{prose(1, 1)}</td><td>{word()}</td></tr>" for _ in range(rng.randint(1, 3))) + "</table>")
            else:
                parts.append(f"<div>{prose(1, 3)}</div>")
        return "".join(parts)

    for _ in range(n):
        inner = body()
        if rng.random() < 0.3:  # boilerplate inside the article
            cut = junk()
            inner = inner + f"<x-junk>{cut}</x-junk>"
        container = rng.choice(["article", "article", "main", "div class=content", "div id=main-content", "div class=post-body", "section class=story", "div class=entry", "div"])
        main = f"<x-main><{container}>{inner}</{container.split(' ')[0]}></x-main>"
        before = "".join(junk() for _ in range(rng.randint(0, 4)))
        after = "".join(junk() for _ in range(rng.randint(0, 4)))
        whole = before + main + after
        if rng.random() < 0.3:
            whole = f'<div class="{rng.choice(["page", "wrapper", "container", "site"])}">{whole}</div>'
        if rng.random() < 0.15:  # pages whose body is one form
            whole = f'<form method=post action="/{word()}"><input type=hidden name={word()}>{whole}</form>'
        yield f"<!DOCTYPE html><html><head><title>{prose(1, 1)}</title></head><body>{whole}</body></html>"


def training_rows(n: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Features and labels of the nodes of generated pages. The markers x-main and x-junk are taken out of the tree first."""
    xs, ys = [], []
    for page in training_pages(n, seed):
        root = parse(page)
        truth: dict[int, bool] = {}

        def lift(node: Node, inside: bool, truth: dict[int, bool]) -> None:
            out = []
            for x in node.inside:
                if isinstance(x, Node):
                    state = True if x.tag == "x-main" else False if x.tag == "x-junk" else inside
                    lift(x, state, truth)
                    if x.tag in ("x-main", "x-junk"):
                        for y in x.inside:
                            if isinstance(y, Node):
                                y.up = node
                        out += x.inside
                        continue
                out.append(x)
            node.inside = out
            truth[id(node)] = inside

        lift(root, False, truth)
        nodes = measured(root)
        holds = [truth[id(m.node)] for m in nodes]
        for i in range(len(nodes) - 1, 0, -1):  # what holds main text is no boilerplate
            holds[nodes[i].up] = holds[nodes[i].up] or holds[i]
        xs.append(features_of(nodes))
        ys += holds
    return np.concatenate(xs), np.array(ys, dtype=float)


@lru_cache(maxsize=2)
def trained(pages: int = 400, seed: int = 11, rounds: int = 50) -> trees.Boosted:
    """The trees, learned from `pages` generated pages."""
    x, y = training_rows(pages, seed)
    return trees.fit(x, y, rounds=rounds, depth=4, rate=0.2, columns=0.7)


def extract(pages: DataFrame, model: trees.Boosted | None = None, *, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """A row per row of pages: page_id, url, text (empty if there is none) and n_chars (its code points).

    A null or empty page has no text; a page of any length is read whole, in time that grows with its length.
    Repeated rows give repeated rows, an empty table gives none, and extra columns are not looked at.
    """
    ship_package(pages.sparkSession)
    model = model or trained()

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            texts = main_texts([x if isinstance(x, str) else None for x in f["html"]], model)
            yield pd.DataFrame({"page_id": f["page_id"].array, "url": f["url"].array, "text": texts, "n_chars": np.array([len(t) for t in texts], dtype=np.int64)})

    kinds = [pages.schema[c].dataType.simpleString() for c in (id_col, url_col)]
    plain = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"), F.col(html_col).cast("string").alias("html"))
    return plain.mapInPandas(run, f"page_id {kinds[0]}, url {kinds[1]}, text string, n_chars long")
