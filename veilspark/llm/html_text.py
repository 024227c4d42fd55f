"""Main text of web pages by a tree-structured graphical model over the DOM.

Every node is content or not. A node's own features give its potential; each parent-child pair has a potential by the kind
of child. Messages run from the leaves to the root and back, which gives exact marginals; text blocks with a marginal of a
half or more are the main text. Weights are trained on labelled pages by following the gradient of the conditional
likelihood, whose expectations are those marginals.
"""

from __future__ import annotations

import re
import uuid
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache
from math import exp, log

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import worker_cache
from .html_pages import END, MARK, labelled_pages
from .html_tree import RAW, Node, parse, walk

TRAIN_PAGES = 1200
EPOCHS = 16
#: Elements whose text is never shown as part of a page's text.
HIDDEN = frozenset(RAW | {"head", "template", "noscript", "select", "option", "button"})
_WORD = re.compile(r"[a-z]+")


def features(node: Node, parent: Node | None) -> list[str]:
    """Names of the features that a node has."""
    if node.tag == "#text":
        n = len(node.text)
        return ["text", f"len{min(9, n.bit_length())}", f"link{(4 * node.linked) // n}", "end" + str(node.text[-1] in ".!?:;\"'"), "in " + (parent.tag if parent else "")]
    out = [node.tag, f"{parent.tag if parent else ''}>{node.tag}"]
    for key in ("class", "id", "role"):
        value = node.attrs.get(key)
        if value:
            out += ["name " + w for w in dict.fromkeys(_WORD.findall(value.lower()))]
    if "hidden" in node.attrs or node.attrs.get("aria-hidden") == "true":
        out.append("hidden")
    return out


def edge_kind(node: Node) -> int:
    if node.tag == "#text":
        return 0
    return 1 if node.tag in ("p", "h1", "h2", "h3", "h4", "h5", "h6", "li", "td", "th", "tr", "pre", "blockquote", "ul", "ol", "table", "tbody", "dd", "dt") else 2


@dataclass
class TreeModel:
    weights: dict[str, float]
    #: For each kind of child the log potentials of (parent, child) = 00, 01, 10, 11.
    edges: list[list[float]]

    def beliefs(self, nodes: list[Node]) -> tuple[list[float], list[tuple[float, float, float, float]]]:
        """Marginals of all nodes, and the joint marginals of each node with its parent (zeros at the root)."""
        n = len(nodes)
        place = {id(x): i for i, x in enumerate(nodes)}
        up_of = [place[id(x.parent)] if x.parent is not None else -1 for x in nodes]
        get = self.weights.get
        own = [sum(get(f, 0.0) for f in features(x, x.parent)) for x in nodes]
        kinds = [edge_kind(x) for x in nodes]
        below = own[:]  # log odds of a node from itself and all under it
        sent = [0.0] * n
        table = [[exp(v) for v in e] for e in self.edges]
        for i in range(n - 1, 0, -1):
            o = exp(max(-30.0, min(30.0, below[i])))
            e00, e01, e10, e11 = table[kinds[i]]
            sent[i] = log((e10 + e11 * o) / (e00 + e01 * o))
            below[up_of[i]] += sent[i]
        total, joint = below[:], [(0.0, 0.0, 0.0, 0.0)] * n
        for i in range(1, n):
            rest = total[up_of[i]] - sent[i]  # log odds of the parent without this child
            p, c = exp(max(-30.0, min(30.0, rest))), exp(max(-30.0, min(30.0, below[i])))
            e00, e01, e10, e11 = table[kinds[i]]
            total[i] = below[i] + log((e01 + e11 * p) / (e00 + e10 * p))
            a, b, d, g = e00, e01 * c, e10 * p, e11 * p * c
            s = a + b + d + g
            joint[i] = (a / s, b / s, d / s, g / s)
        return [1 / (1 + exp(-max(-30.0, min(30.0, t)))) for t in total], joint


def labels_of(nodes: list[Node]) -> list[int]:
    """1 for marked text and every element around some; takes the marks out."""
    place = {id(x): i for i, x in enumerate(nodes)}
    out = [0] * len(nodes)
    for i in range(len(nodes) - 1, -1, -1):
        x = nodes[i]
        if x.tag == "#text" and MARK in x.text:
            x.text = x.text.replace(MARK, "").replace(END, "").strip() or "."
            x.linked = min(x.linked, len(x.text))
            out[i] = 1
        if out[i] and x.parent is not None:
            out[place[id(x.parent)]] = 1
    return out


def train(pages: list[str], epochs: int = EPOCHS, rate: float = 0.6) -> TreeModel:
    """Fit on pages whose main text stands between MARK and END."""
    model = TreeModel({}, [[1.0, -1.0, -1.0, 1.0] for _ in range(3)])
    ready = []
    for source in pages:
        nodes = walk(parse(source))
        labels = labels_of(nodes)
        ready.append((nodes, labels))
    place_of = [{id(x): i for i, x in enumerate(nodes)} for nodes, _ in ready]
    sums: dict[str, float] = {}
    edge_sums = [[1e-6] * 4 for _ in range(3)]
    for epoch in range(epochs):
        for (nodes, labels), place in zip(ready, place_of, strict=True):
            marginals, joint = model.beliefs(nodes)
            step: dict[str, float] = {}
            edge_step = [[0.0] * 4 for _ in range(3)]
            for i, x in enumerate(nodes):
                d = labels[i] - marginals[i]
                if abs(d) > 1e-3:
                    for f in features(x, x.parent):
                        step[f] = step.get(f, 0.0) + d
                if i:
                    k = edge_kind(x)
                    seen = 2 * labels[place[id(x.parent)]] + labels[i]
                    for v in range(4):
                        edge_step[k][v] += (v == seen) - joint[i][v]
            for f, g in step.items():
                g -= 0.002 * model.weights.get(f, 0.0)
                sums[f] = sums.get(f, 1e-6) + g * g
                model.weights[f] = model.weights.get(f, 0.0) + rate * g / sums[f] ** 0.5
            for k in range(3):
                for v in range(4):
                    g = edge_step[k][v]
                    edge_sums[k][v] += g * g
                    model.edges[k][v] = max(-6.0, min(6.0, model.edges[k][v] + rate * g / edge_sums[k][v] ** 0.5))
    return model


@lru_cache(maxsize=4)
def trained_model(pages: int = TRAIN_PAGES) -> TreeModel:
    """Fitted once in a driver: the pages and so the weights are always the same."""
    return train(labelled_pages(pages))


def content_marginals(source: str, model: TreeModel) -> list[tuple[str, float]]:
    """Each shown text block of a page with its marginal, in page order."""
    nodes = walk(parse(source))
    hidden: set[int] = set()
    for x in nodes:
        if x.tag in HIDDEN or (x.parent is not None and id(x.parent) in hidden):
            hidden.add(id(x))
    shown = [x for x in nodes if id(x) not in hidden]
    marginals, _ = model.beliefs(shown)
    return [(x.text, p) for x, p in zip(shown, marginals, strict=True) if x.tag == "#text"]


def main_text(source: str | None, model: TreeModel, least: float = 0.5) -> str:
    """The blocks with a marginal of `least` or more, joined by newlines; empty for a null or empty page."""
    if not source:
        return ""
    return "\n".join(t for t, p in content_marginals(source, model) if p >= least)


def text_column(docs: DataFrame, source: Column, model: TreeModel, least: float = 0.5) -> Column:
    sent = docs.sparkSession.sparkContext.broadcast(model)  # weights of the trained features: a few hundred
    key = uuid.uuid4().hex

    @F.arrow_udf("string")
    def extract(columns: Iterator[pa.Array]) -> Iterator[pa.Array]:
        own = worker_cache(key, lambda: sent.value)
        for column in columns:
            yield pa.array([main_text(column[i].as_py(), own, least) for i in range(len(column))], pa.string())

    return extract(source)


def extract_text(pages: DataFrame, model: TreeModel | None = None, least: float = 0.5) -> DataFrame:
    """page_id, url, text, n_chars of each page from its whole html.

    A null or empty html gives an empty text. Null ids and urls and repeated rows stay; an empty table gives an empty
    result. Columns other than page_id, url and html are not looked at.
    """
    model = model or trained_model()
    rows = pages.select("page_id", "url", "html")
    rows = rows.select("page_id", "url", text_column(rows, F.col("html"), model, least).alias("text"))
    return rows.withColumn("n_chars", F.length("text").cast("long"))
