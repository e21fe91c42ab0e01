"""Main text of web pages by the ratios of their tag paths.

A page is read as a sequence of text nodes, each with its path of tags from the root. Text
length and punctuation are summed up by path and divided by the path's nodes; both ratios are smoothed over
the page's order and fused, with a weight for what the elements on the path say of themselves. The nodes of the paths
that reach a share of the page's typical score are content. Titles, captions and other short blocks come back by the fused score of
a path that holds them, such as the article's, or because they stand between content, or as headings right before it.
"""

from __future__ import annotations

import html
import math
import re
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tidemine.llm.common import chunked

#: Of the mean fused score of the page's text, what a path must reach.
THRESHOLD = 0.2

#: Elements without text, elements that part blocks, and elements without end.
RAW = ("script", "style", "noscript", "template", "svg", "iframe", "object", "textarea", "title", "head")
BLOCKS = frozenset("address article aside blockquote body center dd details dialog div dl dt fieldset figure figcaption footer form h1 h2 h3 h4 h5 h6 header hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
CLOSED_BY_BLOCK = frozenset(("p",))
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
#: What elements say of themselves, by tag, and by words of class, id or role; and words that say nothing beside these.
ARTICLE_TAGS = frozenset(("article", "main"))
ASIDE_TAGS = frozenset(("nav", "footer", "aside", "menu", "header"))
FORM_TAGS = frozenset(("form", "button", "select", "option", "label", "input", "dialog"))
ARTICLE_NAMES = frozenset("article body content entry main post story text".split())
ASIDE_NAMES = frozenset("banner breadcrumb breadcrumbs footer header menu nav navbar navigation newsletter pager pagination popup promo promoted related share sharing sidebar social subscribe toolbar".split())
NEVER_NAMES = frozenset("ad ads adv advert advertisement comment comments consent cookie cookies disqus modal notice respond sponsor sponsored".split())
PLAIN_NAMES = frozenset("area articles bar block bottom box button buttons container global form inner items left links list media network page posts primary right secondary section site slot top unit widget wrapper".split())
#: What a path's score is multiplied by for each kind of element on it, once.
WEIGHTS = {"article": 4.0, "aside": 0.02, "never": 0.0005}
_RAW = re.compile(r"<!--.*?(?:-->|\Z)|<(" + "|".join(RAW) + r")\b[^>]*>.*?(?:</\1\s*>|\Z)", re.S | re.I)
_HEAD = re.compile(r"<head\b.*?(?:</head\s*>|(?=<body\b)|\Z)", re.S | re.I)
_TAG = re.compile(r"<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']+|\"[^\"]*\"|'[^']*')*+)>|<[!?][^>]*>|<[a-zA-Z/!?][^<>]*\Z")
_WORDS = re.compile(r"[A-Z]?[a-z]+|[A-Z]+(?![a-z])")
_NAMED = re.compile(r"(?:^|\s)(?:class|id|role)\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s>]+)", re.I)
_PUNCTUATION = re.compile(r"[.,;:!?…，。、；：！？]")


@dataclass(slots=True)
class _Node:
    path: tuple[str, ...]
    opened: tuple[int, ...]
    block: int
    text: str
    #: What the elements on the path say of themselves, from the root.
    kinds: tuple[str, ...]


def _kind(tag: str, attributes: str, in_article: bool) -> str:
    """article, aside or never, if the element says so, else empty."""
    if tag in FORM_TAGS:
        return "never"
    if tag in ("html", "body"):
        return ""
    said = ""
    for value in _NAMED.findall(attributes):
        for name in value.strip("\"'").split():
            words = {w.lower() for w in _WORDS.findall(name)}
            if not words:
                continue
            if words & NEVER_NAMES and words <= NEVER_NAMES | ASIDE_NAMES | PLAIN_NAMES:
                return "never"
            if words & ASIDE_NAMES and words <= ASIDE_NAMES | PLAIN_NAMES and not (in_article and words <= {"header", "banner"}):
                said = "aside"
            elif words & ARTICLE_NAMES and words <= ARTICLE_NAMES | PLAIN_NAMES and not said and tag in BLOCKS and tag not in ("p", *HEADINGS):
                said = "article"
    if tag in ASIDE_TAGS and not (tag == "header" and in_article):
        return "aside"
    return said or ("article" if tag in ARTICLE_TAGS else "")


def _nodes(page: str) -> list[_Node]:
    page = _RAW.sub(" ", _HEAD.sub(" ", page))
    out: list[_Node] = []
    stack: list[tuple[str, int, str]] = []  # tag, number of the element, what it says of itself
    block = element = at = 0

    def add(text: str) -> None:
        if text.strip():
            out.append(_Node(tuple(s[0] for s in stack), tuple(s[1] for s in stack), block, text, tuple(s[2] for s in stack)))

    for m in _TAG.finditer(page):
        if m.start() > at:
            add(page[at : m.start()])
        at = m.end()
        end, tag, attributes = m.group(1), m.group(2), m.group(3) or ""
        if tag is None:
            continue
        tag = tag.lower()
        if tag in BLOCKS:
            block += 1
        if end:
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] == tag:
                    del stack[i:]
                    break
        else:
            if tag in BLOCKS:  # an open paragraph ends where a block begins
                for i in range(len(stack) - 1, -1, -1):
                    if stack[i][0] in CLOSED_BY_BLOCK:
                        del stack[i:]
                        break
                    if stack[i][0] in BLOCKS:
                        break
            if tag == "br" and out and out[-1].block == block:
                out.append(_Node(out[-1].path, out[-1].opened, block, " ", out[-1].kinds))
            if tag not in VOID and not attributes.endswith("/"):
                element += 1
                stack.append((tag, element, _kind(tag, attributes, any(s[2] == "article" for s in stack))))
    if at < len(page):
        add(page[at:])
    return out


def _smoothed(values: list[float]) -> list[float]:
    """Each value with its neighbours, by weights of a bell curve."""
    weights = [math.exp(-(d * d) / 2) for d in range(-2, 3)]
    out = []
    for i in range(len(values)):
        own = [(w, values[i + d]) for w, d in zip(weights, range(-2, 3), strict=True) if 0 <= i + d < len(values)]
        out.append(sum(w * v for w, v in own) / sum(w for w, _ in own))
    return out


def _weight(kinds: tuple[str, ...]) -> float:
    said = set(kinds)
    return math.prod(w for kind, w in WEIGHTS.items() if kind in said)


Path = tuple[tuple[str, ...], tuple[str, ...]]


def path_scores(nodes: list[_Node]) -> dict[Path, float]:
    """The fused ratio of each path and of each path that holds others.

    Text length and punctuation marks for each node of the path; the geometric mean of the smoothed ratios,
    times the weight of what the path's elements say of themselves.
    """
    sums: dict[Path, list[float]] = {}
    for n in nodes:
        length, marks = len(n.text.strip()), len(_PUNCTUATION.findall(n.text))
        if not length:
            continue
        for depth in range(len(n.path) + 1):
            s = sums.setdefault((n.path[:depth], n.kinds[:depth]), [0.0, 0.0, 0.0])
            s[0] += length
            s[1] += marks
            s[2] += 1
    own = [sums.get((n.path, n.kinds), (0.0, 0.0, 1.0)) for n in nodes]
    length = _smoothed([s[0] / s[2] for s in own])
    marks = _smoothed([s[1] / s[2] for s in own])
    smooth: dict[Path, list[float]] = {}
    for n, a, b in zip(nodes, length, marks, strict=True):
        smooth.setdefault((n.path, n.kinds), []).append(math.sqrt(a * (b + 1)))
    out = {}
    for key, s in sums.items():
        plain = math.sqrt(s[0] / s[2] * (s[1] / s[2] + 1))
        near = smooth.get(key)
        out[key] = (math.sqrt(plain * sum(near) / len(near)) if near else plain) * _weight(key[1])
    return out


def _held(n: _Node) -> list[Path]:
    """The paths around a node that speak for it: from the innermost element that says of itself that it is the article, if nothing within says otherwise."""
    for depth in range(len(n.path), 0, -1):
        if n.kinds[depth - 1] in ("aside", "never"):
            return []
        if n.kinds[depth - 1] == "article":
            return [(n.path[:depth], n.kinds[:depth])]
    return []


def content(nodes: list[_Node]) -> list[_Node]:
    """The nodes that belong to the main text."""
    scores = path_scores(nodes)
    size = [len(n.text.strip()) for n in nodes]
    if not sum(size):
        return []
    own = [scores.get((n.path, n.kinds), 0.0) for n in nodes]
    # The mean over the text, each part by its own score, so that much text with little score counts for little.
    typical = sum(s * s * k for s, k in zip(own, size, strict=True)) / sum(s * k for s, k in zip(own, size, strict=True))
    least = THRESHOLD * typical
    passing = [s >= least for s in own]
    found = [i for i, p in enumerate(passing) if p and size[i]]
    if not found:
        return []
    around = set(nodes[found[0]].opened).intersection(*(nodes[i].opened for i in found))  # the elements that hold all content
    out = []
    for i, n in enumerate(nodes):
        if not passing[i]:
            inside = around <= set(n.opened) and not set(n.kinds) & {"aside", "never"}
            between = inside and found[0] < i < found[-1]
            heading = inside and i < found[0] and all(HEADINGS & set(m.path) for m in nodes[i : found[0]])
            if not (between or heading or any(scores[p] >= least for p in _held(n))):
                continue
        out.append(n)
    return out


def main_text(page: str | None) -> str:
    blocks: dict[int, list[str]] = {}
    for n in content(_nodes(page or "")):
        blocks.setdefault(n.block, []).append(n.text)
    lines = (" ".join(html.unescape("".join(b)).split()) for b in blocks.values())
    return "\n".join(x for x in lines if x)


def extract(pages: DataFrame, html_col: str = "html", keep: tuple[str, ...] = ("page_id",)) -> DataFrame:
    """``keep``, text and n_chars for every page; null and empty html give empty text.

    Columns named text or n_chars in the input are replaced. Repeated rows give repeated rows, an empty table gives an
    empty one, and pages are read whole, however long. Paths whose scores are equal share their fate.
    """
    kept = [c for c in keep if c not in ("text", "n_chars")]

    def kernel(batches):
        for part, texts in chunked(batches, "_html"):
            out = [main_text(t) for t in texts]
            yield pa.RecordBatch.from_arrays([*(part[c] for c in kept), pa.array(out, pa.string()), pa.array([len(t) for t in out], pa.int64())], [*kept, "text", "n_chars"])

    schema = T.StructType([*(pages.schema[c] for c in kept), T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())])
    return pages.select(*kept, F.col(html_col).alias("_html")).mapInArrow(kernel, schema)
