"""Main text of web pages by a tree-structured graphical model over their DOM.

A page is parsed leniently into block elements and the text runs between block boundaries (leaves); inline elements
only mark which characters are link text.  Every node has a hidden label, content or not.  A parent-child potential
(by the child's tag) ties each node to its parent, node potentials tie it to what can be seen of it (tag, class words,
length, link share, ...).  On a tree, one pass of sum-product messages upward and one downward give exact marginals; a
leaf is taken when its marginal is at least 0.5.  Potentials are smoothed log ratios of counts in labelled pages;
`labelled_pages` makes the training set from seeds, and `train` takes any other.

Character references are decoded, white space inside a block becomes one blank, blocks stand in page order joined by
one line feed.  Head, scripts, styles, templates and comments are never text.

Nulls: a null html is empty and gives '' and 0; a null page_id or url is carried.  Broken markup never raises: a tag cut
short at the end of the page is dropped.
"""

from __future__ import annotations

import html as entities
import math
import random
import re
from collections import defaultdict
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

#: Tags by the part they play.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style template noscript textarea title iframe svg object".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q s samp small span strike strong sub sup time tt u var".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
#: An opening tag of the key closes open elements of the values, up to the nearest of SCOPES.
CLOSES = {"li": ("li", "p"), "dt": ("dt", "dd", "p"), "dd": ("dt", "dd", "p"), "tr": ("tr", "td", "th", "p"), "td": ("td", "th", "p"), "th": ("td", "th", "p"), "option": ("option",), "body": ("head",)}
SCOPES = {"li": ("ul", "ol", "menu"), "dt": ("dl",), "dd": ("dl",), "tr": ("table",), "td": ("tr", "table"), "th": ("tr", "table")}
#: Ours: words in class, id and role attributes that speak for or against content.
CONTENT_WORDS = re.compile(r"(?:^|[-_ ])(article|content|post|entry|main|story|text|body|prose|page)")
OTHER_WORDS = re.compile(r"(?:^|[-_ ])(nav|menu|sidebar|side|footer|header|masthead|ads?|advert\w*|promo|sponsor\w*|banner|cookie\w*|consent|notice|alert|comments?|replies|reply|disqus|share|social|related|recommend\w*|widget|breadcrumbs?|subscribe|newsletter|form|login|search|popup|modal|tags?|meta|pagination|pager)(?:$|[-_ s\d])")

TOKEN = re.compile(r"<!--.*?(?:-->|$)|<!\[CDATA\[.*?(?:\]\]>|$)|<[!?][^>]*(?:>|$)|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(>|$)", re.S)
LOOSE = re.compile(r"<(/?)([a-zA-Z][a-zA-Z0-9:-]*)([^>]*)(>|$)", re.S)
ATTRIBUTE = re.compile(r"""(?:^|\s)(class|id|role|data-y)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)


class Node:
    __slots__ = ("tag", "hint", "parent", "children", "text", "linked", "words", "link_words", "label", "commas")

    def __init__(self, tag: str, parent: Node | None, hint: str = ""):
        self.tag, self.hint, self.parent, self.children = tag, hint, parent, []
        self.text, self.linked, self.words, self.link_words, self.label, self.commas = "", 0, 0, 0, None, 0


def hint_of(attributes: str) -> tuple[str, str | None]:
    """What class, id and role say, and the label that a training page may carry."""
    if "=" not in attributes:
        return "", None
    said, label = [], None
    for name, a, b, c in ATTRIBUTE.findall(attributes):
        if name.lower() == "data-y":
            label = a or b or c
        else:
            said.append((a or b or c).lower())
    if not said:
        return "", label
    both = " ".join(said)
    other, content = bool(OTHER_WORDS.search(both)), bool(CONTENT_WORDS.search(both))
    return ("other" if other else "content" if content else "neutral"), label


def parse(page: str) -> list[Node]:
    """The nodes in page order, parents before children; leaves have tag '#'."""
    root = Node("html", None)
    nodes, stack = [root], [root]
    run: list[str] = []
    link_chars, depth, skip, at, size = 0, 0, "", 0, len(page)

    def close_run():
        nonlocal link_chars
        if run:
            text = " ".join(entities.unescape("".join(run)).split())
            if text:
                leaf = Node("#", stack[-1], stack[-1].tag)
                leaf.text, leaf.linked = text, min(link_chars, len(text))
                nodes.append(leaf)
                stack[-1].children.append(leaf)
            run.clear()
        link_chars = 0

    while at < size:
        begin = page.find("<", at)
        if begin < 0:
            begin = size
        if begin > at:
            run.append(page[at:begin])
            if depth:
                link_chars += begin - at
        if begin == size:
            break
        found = TOKEN.match(page, begin)
        if found is None or (found[2] and not found[4] and LOOSE.match(page, begin)[4]):
            found = LOOSE.match(page, begin)
        if found is None:  # a bare '<' is text
            run.append("<")
            at = begin + 1
            continue
        at = found.end()
        tag = found[2]
        if tag is None:
            continue
        tag, closing = tag.lower(), found[1]
        if not found[4]:
            break  # cut short
        if tag in INLINE:
            if tag == "a":
                depth = max(0, depth - 1) if closing else 1
            continue
        if tag == "br":
            run.append("\n")
            continue
        if tag in RAW or tag == "head":
            if not closing and not (found[3].endswith("/") and tag == "svg"):
                stop = re.compile(rf"</{tag}\s*>" if tag != "head" else r"</head\s*>|(?=<body[\s>])", re.I).search(page, at)
                if tag == "head" and stop is None:
                    continue
                at = stop.end() if stop else size
            continue
        if tag in VOID:
            if tag == "hr":
                close_run()
            continue
        close_run()
        depth = 0
        if closing:
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag == tag:
                    del stack[k:]
                    break
            continue
        for k in range(len(stack) - 1, 0, -1):
            open_tag = stack[k].tag
            if open_tag in SCOPES.get(tag, ()):
                break
            if open_tag == "p" or open_tag in CLOSES.get(tag, ()) or (open_tag in HEADINGS and tag in HEADINGS):
                del stack[k:]
                if open_tag != "p":
                    break
            elif tag not in CLOSES:
                break
        if tag in ("html", "body") and len(stack) == 1 and tag == "html":
            continue
        hint, label = hint_of(found[3])
        node = Node(tag, stack[-1], hint)
        node.label = label
        nodes.append(node)
        stack[-1].children.append(node)
        stack.append(node)
    close_run()
    for node in reversed(nodes):
        if node.tag == "#":
            node.words = node.text.count(" ") + 1
            node.link_words = round(node.words * node.linked / max(1, len(node.text)))
            node.commas = node.text.count(",") + node.text.count(". ")
        if node.parent is not None:
            node.parent.words += node.words
            node.parent.link_words += node.link_words
            node.parent.commas += node.commas
    return nodes


_SIZES = (1, 3, 7, 14, 30, 80, 250)
_TAGS = frozenset("html body div section article main p ul ol li dl dt dd table tr td th nav header footer aside form fieldset blockquote pre figure figcaption h1 h2 h3 h4 h5 h6 address details summary".split())


def _size(n: int) -> int:
    for k, limit in enumerate(_SIZES):
        if n <= limit:
            return k
    return len(_SIZES)


def seen(node: Node) -> tuple:
    """What can be seen of a node: (feature, value) keys."""
    share = 0 if not node.link_words else 1 + min(2, 3 * node.link_words // max(1, node.words))
    if node.tag == "#":
        tag = node.hint if node.hint in _TAGS else "?"
        last = node.text[-1]
        return ("lt", tag), ("ll", _size(node.words), share), ("le", last in ".!?\"'»”…:", _size(node.words) > 2), ("lc", min(3, node.commas), node.words > 12), ("ld", node.text[0] in "©®|·›»")
    tag = node.tag if node.tag in _TAGS else "?"
    return ("et", tag), ("eh", node.hint), ("es", _size(node.words), share), ("ec", min(4, node.commas), tag in ("div", "section", "td"))


def edge(node: Node) -> tuple[str, str]:
    """What tells parent-child potentials apart: the child's tag (a leaf's element) and class words."""
    tag = node.hint if node.tag == "#" else node.tag
    return ("#" if node.tag == "#" else node.hint), tag if tag in _TAGS else "?"


#: What is seen of a block and of its element is much the same evidence, so all but class words count this much.
TEMPER = 0.4


class Model:
    """Log potentials: each is the content-minus-other difference, or the four values of an edge."""

    def __init__(self, pages: list[str], smoothing: float = 0.5):
        counts: dict = defaultdict(lambda: [smoothing, smoothing])
        totals: dict = defaultdict(lambda: [2 * smoothing, 2 * smoothing])
        pairs: dict = defaultdict(lambda: [[smoothing, smoothing], [smoothing, smoothing]])
        for page in pages:
            nodes = parse(page)
            label_nodes(nodes)
            for node in nodes:
                for key in seen(node):
                    counts[key][node.label] += 1
                    totals[key[0]][node.label] += 1
                if node.parent is not None:
                    pairs[edge(node)][node.parent.label][node.label] += 1
        self.node = {k: (1 if k[0] == "eh" else TEMPER) * (math.log(v[1] / totals[k[0]][1]) - math.log(v[0] / totals[k[0]][0])) for k, v in counts.items()}
        self.edge = {k: tuple(tuple(x / sum(row) for x in row) for row in v) for k, v in pairs.items()}
        self.unknown = ((0.8, 0.2), (0.2, 0.8))

    def marginals(self, nodes: list[Node]) -> list[float]:
        """P(content) of every node by messages up the tree and down again (as odds, scaled)."""
        at = {id(n): k for k, n in enumerate(nodes)}
        own = [math.exp(max(-30.0, min(30.0, sum(self.node.get(key, 0.0) for key in seen(n))))) for n in nodes]
        tables = [self.edge.get(edge(n), self.unknown) for n in nodes]
        parents = [-1 if n.parent is None else at[id(n.parent)] for n in nodes]
        held, up = list(own), [1.0] * len(nodes)  # odds of content
        for k in range(len(nodes) - 1, 0, -1):
            (a, b), (c, d) = tables[k]
            up[k] = (c + d * held[k]) / (a + b * held[k])
            held[parents[k]] = min(1e250, max(1e-250, held[parents[k]] * up[k]))
        belief = list(held)
        for k in range(1, len(nodes)):
            (a, b), (c, d) = tables[k]
            rest = min(1e250, max(1e-250, belief[parents[k]] / up[k]))
            belief[k] = min(1e250, max(1e-250, held[k] * (b + d * rest) / (a + c * rest)))
        return [x / (1 + x) for x in belief]

    def extract(self, page: str) -> str:
        nodes = parse(page)
        return "\n".join(n.text for n, p in zip(nodes, self.marginals(nodes)) if n.tag == "#" and p >= 0.5)


def label_nodes(nodes: list[Node]) -> None:
    """Leaves take the nearest data-y above them (other without one); elements the label of most of their words."""
    content = defaultdict(int)
    for node in nodes:
        if node.tag == "#":
            up = node.parent
            while up is not None and up.label not in ("0", "1"):
                up = up.parent
            node.label = int(up is not None and up.label == "1")
    for node in reversed(nodes):
        if node.tag == "#":
            content[id(node.parent)] += node.words * node.label
    for node in reversed(nodes):
        if node.tag != "#" and node.parent is not None:
            content[id(node.parent)] += content[id(node)]
    for node in nodes:
        if node.tag != "#":
            node.label = int(2 * content[id(node)] > node.words)


def labelled_pages(n: int = 600, seed: int = 11) -> list[str]:
    """Pages of varied make, data-y marking what is content (1) and what isn't (0)."""
    r = random.Random(seed)
    syllables = "an be co da el fi ga ho in ja ki lo mu ne or pa qui ra so tu un ve wi za".split()
    word = lambda: "".join(r.choice(syllables) for _ in range(r.randint(1, 4)))

    def some(a, b, stop=True):
        words = [word() for _ in range(r.randint(a, b))]
        for k in range(len(words)):
            if stop and r.random() < 0.12:
                words[k] += r.choice(",.")
        return (" ".join(words).capitalize() + ("." if stop else "")).replace("..", ".")

    link = lambda t=None: f'<a href="/{word()}">{t or some(1, 3, False)}</a>'
    links = lambda a, b: "<ul>" + "".join(f"<li>{link()}</li>" for _ in range(r.randint(a, b))) + "</ul>"
    named = lambda *names: r.choice([f' class="{r.choice(names)}"', f' id="{r.choice(names)}"', ""])

    def paragraph():
        text = some(*r.choice([(1, 6), (8, 40), (30, 120), (60, 200)]))
        if r.random() < 0.15:
            text = text.replace(" ", f" {link(word())} ", 1)
        if r.random() < 0.1:
            text = f"<b>{text}<br>" if r.random() < 0.5 else f"<em>{text}</em>"
        return f"<p>{text}" + ("</p>" if r.random() < 0.9 else "")

    def body():
        out = [f"<h1>{some(2, 12, r.random() < 0.3)}</h1>"] if r.random() < 0.85 else []
        for _ in range(r.choice([1, 2, 3, 5, 8, 14])):
            kind = r.random()
            if kind < 0.78:
                out.append(paragraph())
            elif kind < 0.84:
                out.append(f"<h{(d := r.choice('234'))}>{some(2, 8, False)}</h{d}>")
            elif kind < 0.89:
                out.append("<ul>" + "".join(f"<li>{some(3, 18)}</li>" for _ in range(r.randint(2, 5))) + "</ul>")
            elif kind < 0.92:
                out.append(f"<blockquote><p>{some(8, 40)}</p></blockquote>")
            elif kind < 0.94:
                out.append(f"<pre>{some(4, 20, False)}</pre>")
            elif kind < 0.96:
                out.append("<table>" + "".join(f"<tr><td>{some(1, 4, False)}</td><td>{some(1, 8, False)}</td></tr>" for _ in range(r.randint(2, 4))) + "</table>")
            elif kind < 0.98:
                out.append(f"<figure><img src=x><figcaption>{some(3, 14)}</figcaption></figure>")
            else:
                out.append(f'<div data-y="0"{r.choice([" class=ad", " class=advert", " class=promo"])}>{some(3, 12)}</div>')
        return "".join(out)

    def main():
        inner = body()
        kind = r.random()
        if kind < 0.45:
            return f'<article data-y="1"{named("post", "entry")}>{inner}</article>'
        if kind < 0.6:
            return f'<main data-y="1">{inner}</main>'
        if kind < 0.9:
            return f'<div data-y="1"{named("content", "main-content", "post-body", "story", "article-text")}>{inner}</div>'
        return f'<section data-y="1"{named("content", "entry-content")}>{inner}</section>'

    box = lambda tag, inner, *names: f'<{tag} data-y="0"{named(*names)}>{inner}</{tag}>'
    hinted = lambda inner, *names: f'<div data-y="0" class="{r.choice(names)}">{inner}</div>'
    before = [
        lambda: box("nav", links(3, 8), "nav", "menu"),
        lambda: box("header", link() + links(2, 6), "header", "masthead"),
        lambda: hinted(links(3, 8), "menu", "navbar", "top-nav"),
        lambda: hinted(some(3, 14), "ad", "advert", "banner", "promo"),
        lambda: hinted(some(8, 25) + "<button>ok</button>", "cookie-notice", "consent", "notice"),
        lambda: hinted(" › ".join(link() for _ in range(3)), "breadcrumb"),
        lambda: box("form", f'<label>{some(1, 2, False)}</label><input name=q><button>{word()}</button>', "search", "login"),
        lambda: box("aside", f"<h3>{some(1, 3, False)}</h3>" + links(3, 6), "sidebar"),
    ]
    after = [
        lambda: box("footer", f"&copy; {word()}.example &middot; {some(3, 12)}", "footer"),
        lambda: box("footer", links(2, 5) + f"<p>{some(4, 14)}</p>", "footer", "site-footer"),
        lambda: hinted(f"&copy; {some(3, 10)}", "footer", "site-footer"),
        lambda: box("aside", f"<h3>{some(1, 3, False)}</h3><p>{some(6, 25)}</p>" + links(2, 4), "sidebar"),
        lambda: hinted(f"<h4>{some(1, 3, False)}</h4>" + links(3, 6), "related", "sidebar", "widget"),
        lambda: f'<{(t := r.choice(["section", "div"]))} data-y="0" class="{r.choice(["comments", "comment-list", "replies"])}"><h3>{some(1, 2, False)}</h3>' + "".join(f'<div class="comment"><p>{some(4, 60)}</p></div>' for _ in range(r.randint(1, 5))) + f"</{t}>",
        lambda: box("form", f"<p>{some(4, 14)}</p><input name=mail><button>{word()}</button>", "newsletter", "subscribe"),
        lambda: hinted(link() + " " + link(), "share", "social"),
    ]
    pages = []
    for _ in range(n):
        parts = [f() for f in r.sample(before, r.randint(1, 4))] + [main()] + [f() for f in r.sample(after, r.randint(1, 4))]
        inside = "".join(parts)
        if r.random() < 0.3:
            inside = f'<div{named("wrapper", "container")}>{inside}</div>'
        pages.append(f"<!DOCTYPE html><html><head><title>{word()}</title></head><body>{inside}</body></html>")
    return pages


@lru_cache(maxsize=1)
def default_model() -> Model:
    return Model(labelled_pages())


def extract_text(pages: DataFrame, model: Model | None = None) -> DataFrame:
    """page_id, url, text, n_chars of every page."""
    model = model or default_model()

    def run(batches):
        for batch in batches:
            texts = [model.extract(x or "") for x in batch.column("html").to_pylist()]
            yield pa.RecordBatch.from_pydict({"page_id": batch.column("page_id"), "url": batch.column("url"), "text": pa.array(texts, pa.string()), "n_chars": pa.array([len(t) for t in texts], pa.int64())})

    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    return rows.mapInArrow(run, "page_id long, url string, text string, n_chars long")


def op10_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The main text of every page."""
    return extract_text(common.table(spark, sf_dir, "pages"))
