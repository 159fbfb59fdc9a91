"""Main-text extraction with a tree-structured graphical model over the DOM.

A page is a tree of block elements with its runs of text as leaves. Every node is content or not: log-potentials
of its own features (tag, words of class and id, share of linked text) and of its parent's state. Sum-product messages
go up and down the tree, all pages of a batch at once, level by level, and give each node's marginal. Weights maximise the
likelihood of labelled pages; the gradient is the features' observed minus expected counts. Text leaves with a
marginal of one half or more are the main text.
"""

from __future__ import annotations

import html as html_lib
import re
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import cached_property, lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from votemine.llm.common import text_batches
from votemine.llm.dom_pages import labelled_page

#: Element groups.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style title noscript template iframe object svg math textarea xmp noembed noframes".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd mark nobr q rp rt ruby s samp small span strike strong sub sup time tt u var".split())
BLOCK_STARTS = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
#: Elements that carry text wherever they stand; without a telling name they follow their parent.
FLOW = frozenset("p ul ol li dl dt dd table caption thead tbody tfoot tr td th h1 h2 h3 h4 h5 h6 blockquote pre figure figcaption details summary center".split())
#: An element in the first place is closed by the start of one in the second.
CLOSES = {
    "p": BLOCK_STARTS, "li": frozenset({"li"}), "dt": frozenset({"dt", "dd"}), "dd": frozenset({"dt", "dd"}), "option": frozenset({"option", "optgroup"}),
    "td": frozenset({"td", "th", "tr", "tbody", "tfoot"}), "th": frozenset({"td", "th", "tr", "tbody", "tfoot"}), "tr": frozenset({"tr", "tbody", "tfoot"}), "head": frozenset({"body"}),
}
SCOPES = frozenset("table td th caption button html body".split())
#: Words of class, id and role names that tell something.
NAMES = frozenset(
    "nav navbar navigation menu breadcrumb breadcrumbs pagination topbar header masthead footer sidebar side aside widget related recommended ad ads advert advertisement sponsored "
    "sponsor promo banner cookie cookies consent gdpr notice alert popup modal comment comments reply replies responses discussion reader share social subscribe newsletter login "
    "search form copyright legal tags site article content main post entry story body text container wrapper page layout inner".split()
)
TOKEN = re.compile(
    r"""<!--(?:>|->|.*?(?:--!?>|\Z))|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']++|"[^"]*+"|'[^']*+')*+)>|<(/?)([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z)|</[^>]*(?:>|\Z)""",
    re.S,
)
ATTRIBUTE = re.compile(r"""([^\s"'<>/=]+)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""")
#: Attributes that name a part. Others, such as data-* or aria-*, say nothing, and hidden parts are judged by their names like any other.
NAMING = frozenset("class id role".split())
_NAME_WORDS = re.compile(r"[A-Z]?[a-z]+|[A-Z]+")


@dataclass
class Tree:
    """Nodes in page order; parents come before children."""

    parent: list[int] = field(default_factory=list)
    depth: list[int] = field(default_factory=list)
    tag: list[str] = field(default_factory=list)
    names: list[set[str]] = field(default_factory=list)
    label: list[int] = field(default_factory=list)
    text: list[str | None] = field(default_factory=list)  # of leaves, white space collapsed
    linked: list[int] = field(default_factory=list)

    def add(self, parent: int, tag: str, names: set[str], label: int, text: str | None = None, linked: int = 0) -> int:
        self.parent.append(parent)
        self.depth.append(self.depth[parent] + 1 if parent >= 0 else 0)
        self.tag.append(tag)
        self.names.append(names)
        self.label.append(label)
        self.text.append(text)
        self.linked.append(linked)
        return len(self.parent) - 1


def parse(page: str) -> Tree:
    """Lenient: unclosed and stray tags, missing ends, and pages cut off anywhere."""
    tree = Tree()
    tree.add(-1, "#root", set(), 0)
    stack, run, links, linked = [0], [], 0, 0

    def flush() -> None:
        nonlocal linked
        if run:
            text = " ".join("".join(run).split())
            run.clear()
            if text:
                tree.add(stack[-1], "#text", set(), tree.label[stack[-1]], text, linked)
        linked = 0

    def say(raw: str) -> None:
        nonlocal linked
        text = html_lib.unescape(raw)
        run.append(text)
        if links:
            linked += len(text)

    at, end = 0, len(page)
    while at < end:
        m = TOKEN.search(page, at)
        if m is None:
            say(page[at:])
            break
        if m.start() > at:
            say(page[at : m.start()])
        at = m.end()
        name = (m[2] or m[5] or "").lower()
        if not name or (m[2] is None and not m[0].endswith(">")):
            continue
        closing, attributes = m[1] or m[4], m[3] or m[6] or ""
        if name in INLINE:
            if name == "a":
                links = max(0, links - 1) if closing else links + 1
            continue
        if name == "br":
            run.append("\n")
            continue
        if closing:
            for i in range(len(stack) - 1, 0, -1):
                if tree.tag[stack[i]] == name:
                    flush()
                    del stack[i:]
                    links = 0 if name in BLOCK_STARTS else links
                    break
            continue
        if name in VOID:
            if name == "hr":
                flush()
            continue
        if name in RAW:
            if not attributes.endswith("/"):
                close = re.compile(rf"</{name}(?=[\s/>])[^>]*>|\Z", re.I).search(page, at)
                at = close.end() if close.end() > close.start() else end
            continue
        flush()
        for i in range(len(stack) - 1, 0, -1):
            open_ = tree.tag[stack[i]]
            if name in CLOSES.get(open_, ()):
                del stack[i:]
                break
            if open_ in SCOPES or (open_ != "p" and open_ in ("ul", "ol", "dl", "select") and name in ("li", "dt", "dd", "option")):
                break
        label, names = tree.label[stack[-1]], set()
        for a in ATTRIBUTE.finditer(attributes):
            key, value = a[1].lower(), a[2] or a[3] or a[4] or ""
            if key == "data-y":
                label = int(value == "1")
            elif key in NAMING:
                names.update(w.lower() for w in _NAME_WORDS.findall(value) if w.lower() in NAMES)
        stack.append(tree.add(stack[-1], name, names, label))
    flush()
    return tree


class Vocabulary:
    """Feature names to numbers; grows in training only."""

    def __init__(self) -> None:
        self.numbers: dict[str, int] = {}
        self.open = True

    def __call__(self, name: str) -> int:
        if self.open:
            return self.numbers.setdefault(name, len(self.numbers))
        return self.numbers.get(name, -1)


def features(tree: Tree, i: int) -> Iterator[str]:
    """Plain flow elements and ordinary text have none: whatever their number, they say nothing against their parent."""
    tag, names = tree.tag[i], tree.names[i]
    if tag == "#text":
        text = tree.text[i] or ""
        if tree.linked[i] >= 0.7 * len(text):
            yield "linked"
        if "©" in text:
            yield "copyright"
    elif tag not in FLOW or names:
        yield f"tag:{tag}"
        if i:
            yield f"tag:{tag}<{tree.tag[tree.parent[i]]}"
        for name in names:
            yield f"name:{name}"
        if not names:
            yield f"plain:{tag}"


@dataclass
class Forest:
    parent: np.ndarray
    depth: np.ndarray
    edge: np.ndarray  # 0: a part below its parent, 1: a plain flow element, 2: text
    node: np.ndarray  # node and number of each feature
    feature: np.ndarray

    @staticmethod
    def of(trees: list[Tree], vocabulary: Vocabulary) -> Forest:
        parent, depth, edge, node, feature, base = [], [], [], [], [], 0
        for tree in trees:
            parent += [p + base if p >= 0 else -1 for p in tree.parent]
            depth += tree.depth
            edge += [2 if t == "#text" else int(t in FLOW and not names) for t, names in zip(tree.tag, tree.names, strict=True)]
            for i in range(len(tree.parent)):
                for name in features(tree, i):
                    if (f := vocabulary(name)) >= 0:
                        node.append(base + i)
                        feature.append(f)
            base += len(tree.parent)
        return Forest(*(np.array(x, dtype=np.int64) for x in (parent, depth, edge, node, feature)))

    def levels(self) -> list[np.ndarray]:
        """Nodes by depth, those of one parent next to each other."""
        order = np.lexsort((self.parent, self.depth))
        return np.split(order, np.searchsorted(self.depth[order], np.arange(1, self.depth.max() + 1))) if len(order) else []

    @cached_property
    def steps(self) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """For each level below the roots: its nodes, the first node of each family, and the families' parents."""
        out = []
        for nodes in self.levels()[1:]:
            parents = self.parent[nodes]
            first = np.flatnonzero(np.r_[True, parents[1:] != parents[:-1]])
            out.append((nodes, first, parents[first]))
        return out


def _lse(a: np.ndarray, axis: int) -> np.ndarray:
    m = a.max(axis=axis, keepdims=True)
    return (m + np.log(np.exp(a - m).sum(axis=axis, keepdims=True))).squeeze(axis)


@dataclass
class Weights:
    own: np.ndarray  # a feature's weight for content
    pair: np.ndarray  # edge kind x parent state x child state: log-shares of the child's states, so children without evidence weigh nothing

    @staticmethod
    def of(own: np.ndarray, raw: np.ndarray) -> Weights:
        return Weights(own, raw - _lse(raw, axis=2)[..., None])


def marginals(forest: Forest, weights: Weights) -> tuple[np.ndarray, np.ndarray]:
    """Probability of content per node, and of each (parent state, child state) per node with a parent."""
    n = len(forest.parent)
    up = np.zeros((n, 2))
    up[:, 1] = np.bincount(forest.node, weights=weights.own[forest.feature], minlength=n)
    sent = np.zeros((n, 2))
    for nodes, first, parents in forest.steps[::-1]:
        sent[nodes] = message = np.logaddexp.reduce(weights.pair[forest.edge[nodes]] + up[nodes][:, None, :], axis=2)
        up[parents] += np.add.reduceat(message, first, axis=0)
    belief = up.copy()
    pairs = np.zeros((n, 2, 2))
    for nodes, _, _ in forest.steps:
        parents = forest.parent[nodes]
        joint = weights.pair[forest.edge[nodes]] + (belief[parents] - sent[nodes])[:, :, None] + up[nodes][:, None, :]
        by_child = np.logaddexp(joint[:, 0], joint[:, 1])
        pairs[nodes] = np.exp(joint - np.logaddexp(by_child[:, 0], by_child[:, 1])[:, None, None])
        belief[nodes] = by_child
    return np.exp(belief[:, 1] - np.logaddexp(belief[:, 0], belief[:, 1])), pairs


@dataclass
class Extractor:
    vocabulary: Vocabulary
    weights: Weights

    def texts(self, pages: list[str]) -> list[str]:
        trees = [parse(p) for p in pages]
        if not trees:
            return []
        content, _ = marginals(Forest.of(trees, self.vocabulary), self.weights)
        out, base = [], 0
        for tree in trees:
            out.append("\n".join(t for i, t in enumerate(tree.text) if t is not None and content[base + i] >= 0.5))
            base += len(tree.parent)
        return out


@lru_cache(maxsize=4)
def train(pages: int = 600, rounds: int = 250, rate: float = 0.1, decay: float = 3e-4) -> Extractor:
    """Likelihood ascent (Adam) on seeded labelled pages. An element counts as content if any text below it does."""
    vocabulary, trees = Vocabulary(), [parse(labelled_page(s)) for s in range(pages)]
    for tree in trees:
        has = [0] * len(tree.parent)
        for i in range(len(tree.parent) - 1, 0, -1):
            if tree.tag[i] == "#text":
                has[i] = tree.label[i]
            has[tree.parent[i]] |= has[i]
        tree.label = has
    forest = Forest.of(trees, vocabulary)
    vocabulary.open = False
    y = np.array([v for t in trees for v in t.label])
    child = np.flatnonzero(forest.parent >= 0)
    seen_pair = np.zeros((3, 2, 2))
    np.add.at(seen_pair, (forest.edge[child], y[forest.parent[child]], y[child]), 1)
    k = len(vocabulary.numbers)
    kinds = [child[forest.edge[child] == e] for e in (0, 1, 2)]
    seen_own = np.bincount(forest.feature, weights=y[forest.node], minlength=k)
    flat = np.zeros(k + 12)
    m, v = np.zeros_like(flat), np.zeros_like(flat)
    for t in range(1, rounds + 1):
        weights = Weights.of(flat[:k], flat[k:].reshape(3, 2, 2))
        content, pairs = marginals(forest, weights)
        by_pair = seen_pair - np.stack([pairs[nodes].sum(axis=0) for nodes in kinds])
        by_pair -= np.exp(weights.pair) * by_pair.sum(axis=2, keepdims=True)
        gradient = np.r_[seen_own - np.bincount(forest.feature, weights=content[forest.node], minlength=k), by_pair.ravel()] / pages - decay * flat
        m, v = 0.9 * m + 0.1 * gradient, 0.999 * v + 0.001 * gradient**2
        flat = flat + rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return Extractor(vocabulary, Weights.of(flat[:k], flat[k:].reshape(3, 2, 2)))


def extract(pages: DataFrame, extractor: Extractor | None = None, batch_chars: int = 1 << 19) -> DataFrame:
    """page_id, url, text, n_chars for every row of `pages(page_id, url, html)`.

    Null html counts as empty and gives an empty text. Character references are decoded, white space inside a block becomes
    one blank, blocks are joined by line feeds in page order. Repeated rows give a row each; other columns are ignored.
    """
    text_batches(pages.sparkSession)
    extractor = extractor or train()
    names = ["page_id", "url", "text", "n_chars"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, held, size = [], [], 0
            for i in range(batch.num_rows):
                held.append(batch.column(2)[i].as_py() or "")
                size += len(held[-1])
                if size >= batch_chars:
                    texts += extractor.texts(held)
                    held, size = [], 0
            texts += extractor.texts(held)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=names)

    rows = pages.select(F.col("page_id").cast("long"), F.col("url").cast("string"), F.col("html").cast("string"))
    return rows.mapInArrow(run, "page_id long, url string, text string, n_chars long")
