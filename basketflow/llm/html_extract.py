"""Main text of web pages by a tree-structured graphical model over the DOM.

Each element is a binary variable (main text or not). Its unary potential is a linear score of what the element looks like; a
parent-child potential, one table for each kind of child, ties it to its parent. Sum-product message passing, once upward and
once downward, gives every element's marginal; text directly inside an element is kept where the marginal is one half or
more. Weights are learned by gradient ascent on the exact likelihood of labelled pages (``html_pages``), with the expected
counts from the same message passing. Pages of a batch are one forest, handled level by level as numpy arrays.

Scripts, styles, heads and comments are markup, never text. Blocks are parted by one line feed; white space inside one becomes
one space; character references are decoded. A line break is white space inside its block.

Defined cases: a null or empty page gives an empty text; pages cut off anywhere, unclosed, crossed or unknown tags are read as
they stand; text outside any element hangs on the root, which is never main text, and is dropped, so a page without any element
gives an empty text; repeated rows give one result each; an empty table gives no rows;
columns beyond page_id, url and html are ignored.
"""

from __future__ import annotations

import html
import re
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from basketflow.llm import html_pages
from basketflow.llm import text_arrays as ta
from basketflow.llm.common import bounded_batches

# Elements by what they do in a page.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
HIDDEN = frozenset("head script style template noscript iframe object svg math canvas audio video select textarea title".split())
RAW = frozenset("script style textarea title noscript iframe template".split())
BLOCK = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol optgroup option p pre search section summary table tbody td tfoot th thead tr ul caption".split())
CLOSES = {
    **{t: ("p",) for t in "address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre search section summary table ul".split()},
    "li": ("li", "p"), "dt": ("dt", "dd", "p"), "dd": ("dt", "dd", "p"), "td": ("td", "th", "p"), "th": ("td", "th", "p"), "tr": ("tr", "td", "th", "p"), "option": ("option",), "body": ("head",),
}
SCOPE = {"li": ("ul", "ol", "menu"), "dt": ("dl",), "dd": ("dl",), "td": ("table", "tr"), "th": ("table", "tr"), "tr": ("table",), "p": ("td", "th", "button", "table")}
KINDS = "html body div section article main p h1 h2 h3 h4 h5 h6 ul ol li a b i em strong span code pre blockquote table tr td th dl dt dd figure figcaption nav header footer aside form button label input address details img".split()
SIGNS = "ad ads advert sponsor promo banner cookie consent notice nav menu header head footer foot sidebar side aside comment reply related share social breadcrumb form newsletter subscribe search login popup modal widget content article post entry main body story text wrapper container page".split()
# end of fixed values

_KIND, _SIGN = {t: i for i, t in enumerate(KINDS)}, {t: i for i, t in enumerate(SIGNS)}
_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|</([a-zA-Z][^\s/>]*)[^>]*(?:>|\Z)|<([a-zA-Z][^\s/>]*)([^>\"']*(?:(?:\"[^\"]*\"|'[^']*')[^>\"']*)*)(?:>|\Z)", re.S)
_NAMED = re.compile(r"(?:^|\s)(?:class|id|role)\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s\"']+)", re.I)
_MARK = re.compile(r"data-main=\"?([01])")
_RAW_END = {t: re.compile(rf"</{t}[^>]*(?:>|\Z)", re.I | re.A) for t in RAW}
_PARTS = re.compile(r"[a-z]+")
_NUMBERS = 8
DIMS = len(KINDS) + 1 + 2 * len(SIGNS) + _NUMBERS


@lru_cache(maxsize=20_000)
def _signs(attributes: str) -> tuple[int, ...]:
    out = set()
    for m in _NAMED.finditer(attributes):
        for part in _PARTS.findall(m[1].lower()):
            if part in _SIGN:
                out.add(_SIGN[part])
            out.update(len(SIGNS) + k for s, k in _SIGN.items() if len(s) > 3 and s in part)
    return tuple(sorted(out))


class Page:
    """A page's elements (parent, depth, kind, signs, label) and its text in page order."""

    __slots__ = ("depth", "kind", "label", "parent", "signs", "stream", "tag")

    def __init__(self, markup: str):
        self.parent, self.depth, self.kind, self.signs, self.label, self.tag = [-1], [0], [_KIND["html"]], [()], [0], [""]
        self.stream: list[tuple[int, str] | None] = []  # text with its element; None between blocks
        self._read(markup)

    def _read(self, markup: str) -> None:
        stack, open_, hidden, at, end = [0], {}, 0, 0, len(markup)
        stream, tags = self.stream, self.tag

        def pop() -> None:
            nonlocal hidden
            tag = tags[stack.pop()]
            open_[tag] -= 1
            if tag in HIDDEN:
                hidden -= 1
            if tag in BLOCK:
                stream.append(None)

        while at < end:
            m = _TOKEN.search(markup, at)
            upto = m.start() if m else end
            if upto > at and not hidden:
                stream.append((stack[-1], html.unescape(markup[at:upto])))
            if not m:
                break
            at = m.end()
            if m[2] is not None:
                tag, attributes = m[2].lower(), m[3] or ""
                for close in CLOSES.get(tag, ()):
                    if open_.get(close):
                        k = len(stack) - 1
                        while k and tags[stack[k]] != close and tags[stack[k]] not in SCOPE.get(close, ()):
                            k -= 1
                        if k and tags[stack[k]] == close:
                            while len(stack) > k:
                                pop()
                if tag == "br":
                    if not hidden:
                        stream.append((stack[-1], " "))
                    continue
                if tag in BLOCK:
                    stream.append(None)
                if tag in VOID:
                    continue
                if tag in RAW:
                    close = _RAW_END[tag].search(markup, at)
                    at = close.end() if close else end
                    continue
                if tag in ("html", "body") and open_.get(tag):
                    continue
                top = stack[-1]
                mark = _MARK.search(attributes)
                self.parent.append(top)
                self.depth.append(self.depth[top] + 1)
                self.kind.append(_KIND.get(tag, len(KINDS)))
                self.signs.append(_signs(attributes) if "=" in attributes else ())
                self.label.append(int(mark[1]) if mark else self.label[top])
                stack.append(len(tags))
                tags.append(tag)
                open_[tag] = open_.get(tag, 0) + 1
                if tag in HIDDEN:
                    hidden += 1
            elif m[1] is not None:
                tag = m[1].lower()
                if re.fullmatch("h[1-6]", tag) and not open_.get(tag):
                    tag = next((t for t in ("h1", "h2", "h3", "h4", "h5", "h6") if open_.get(t)), tag)
                if open_.get(tag):
                    while tags[stack[-1]] != tag:
                        pop()
                    pop()
                elif tag in BLOCK:
                    stream.append(None)

    def text(self, keep: np.ndarray) -> str:
        blocks, now = [], []
        for item in self.stream:
            if item is None:
                if now:
                    blocks.append(" ".join("".join(now).split()))
                    now = []
            elif keep[item[0]]:
                now.append(item[1])
        if now:
            blocks.append(" ".join("".join(now).split()))
        return "\n".join(b for b in blocks if b)


class Forest:
    """Pages side by side: parents, levels and features of all their elements."""

    def __init__(self, pages: list[Page]):
        self.pages = pages
        count = np.array([len(p.parent) for p in pages], dtype=np.int64)
        self.at = np.concatenate([[0], np.cumsum(count)])
        n = int(self.at[-1])
        parent = np.array([x for p in pages for x in p.parent], dtype=np.int64)
        self.root = parent < 0
        self.parent = np.where(self.root, -1, parent + np.repeat(self.at[:-1], count))
        self.kind = np.array([x for p in pages for x in p.kind], dtype=np.int64)
        depth = np.array([x for p in pages for x in p.depth], dtype=np.int64)
        order = np.argsort(depth, kind="stable")
        self.levels = np.split(order, np.flatnonzero(np.diff(depth[order])) + 1)
        self.signs_at = np.repeat(np.arange(n), [len(s) for p in pages for s in p.signs])
        self.signs = np.array([x for p in pages for s in p.signs for x in s], dtype=np.int64)
        self.numbers = self._numbers(n, count)

    def _numbers(self, n: int, count: np.ndarray) -> np.ndarray:
        own, marks = np.zeros(n), np.zeros(n)
        for base, p in zip(self.at, self.pages, strict=False):
            for item in p.stream:
                if item is not None:
                    own[base + item[0]] += len(item[1])
                    marks[base + item[0]] += item[1].count(".") + item[1].count(",")
        every, linked = own.copy(), np.where(self.kind == _KIND["a"], own, 0.0)
        for level in reversed(self.levels[1:]):
            up = self.parent[level]
            np.add.at(every, up, every[level])
            np.add.at(linked, up, np.where(self.kind[level] == _KIND["a"], every[level], linked[level]))
        page = np.repeat(every[self.at[:-1]], count)
        return np.stack([np.log1p(own) / 8, np.log1p(every) / 8, linked / np.maximum(every, 1), every / np.maximum(page, 1), own == 0, np.minimum(marks / np.maximum(own, 1) * 20, 1), every < 60, np.ones(n)], 1).astype(np.float64)

    def scores(self, w: np.ndarray) -> np.ndarray:
        k = len(KINDS) + 1
        out = w[self.kind] + self.numbers @ w[k + 2 * len(SIGNS) :]
        np.add.at(out, self.signs_at, w[k + self.signs])
        return out

    def gathered(self, residual: np.ndarray) -> np.ndarray:
        """The gradient of the scores' weights."""
        k = len(KINDS) + 1
        return np.concatenate([np.bincount(self.kind, residual, k), np.bincount(self.signs, residual[self.signs_at], 2 * len(SIGNS)), self.numbers.T @ residual])


def _log_sum(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.logaddexp(a, b)


@dataclass
class TreeModel:
    """``unary``: weights of the features; ``pair[kind, parent, child]``: parent-child potentials."""

    unary: np.ndarray
    pair: np.ndarray

    def marginals(self, f: Forest) -> tuple[np.ndarray, np.ndarray]:
        """(probability of main text, joint probabilities of parent and child) by sum-product."""
        n = len(f.kind)
        below = np.zeros((n, 2))  # own score and the messages of the children
        below[:, 1] = f.scores(self.unary)
        below[f.root, 1] -= 1e3  # the root is a page, not main text
        message = np.zeros((n, 2))
        for level in reversed(f.levels[1:]):
            t = self.pair[f.kind[level]] + below[level][:, None, :]
            message[level] = _log_sum(t[:, :, 0], t[:, :, 1])
            np.add.at(below, f.parent[level], message[level])
        belief = below.copy()
        joint = np.zeros((n, 2, 2))
        for level in f.levels[1:]:
            outside = belief[f.parent[level]] - message[level]
            t = outside[:, :, None] + self.pair[f.kind[level]] + below[level][:, None, :]
            t -= t.max(axis=(1, 2), keepdims=True)
            e = np.exp(t)
            joint[level] = e / e.sum(axis=(1, 2), keepdims=True)
            belief[level] = below[level] + _log_sum(*(outside[:, p, None] + self.pair[f.kind[level], p, :] for p in (0, 1)))
        return 1 / (1 + np.exp(np.clip(belief[:, 0] - belief[:, 1], -500, 500))), joint

    @classmethod
    def fit(cls, pages: list[Page], rounds: int = 150, rate: float = 0.15, decay: float = 2e-4) -> TreeModel:
        f = Forest(pages)
        y = np.array([x for p in pages for x in p.label], dtype=np.int64)
        model = cls(np.zeros(DIMS), np.zeros((len(KINDS) + 1, 2, 2)))
        child = np.flatnonzero(~f.root)
        seen = np.zeros_like(model.pair)
        np.add.at(seen, (f.kind[child], y[f.parent[child]], y[child]), 1)
        m = [np.zeros_like(model.unary), np.zeros_like(model.pair)]
        v = [np.zeros_like(model.unary), np.zeros_like(model.pair)]
        for step in range(1, rounds + 1):
            p, joint = model.marginals(f)
            expected = np.zeros_like(model.pair)
            np.add.at(expected, f.kind[child], joint[child])
            for k, (x, g) in enumerate(((model.unary, f.gathered(y - p)), (model.pair, seen - expected))):
                g = g / len(pages) - decay * x
                m[k] = 0.9 * m[k] + 0.1 * g
                v[k] = 0.99 * v[k] + 0.01 * g * g
                x += rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.99**step)) + 1e-8)
        return model


@lru_cache(maxsize=2)
def trained(pages: int = 400, seed: int = 1) -> TreeModel:
    rng = np.random.default_rng(seed)
    return TreeModel.fit([Page(html_pages.page(rng)) for _ in range(pages)])


def main_texts(markups: list[str | None], model: TreeModel) -> list[str]:
    if not markups:
        return []
    pages = [Page(x or "") for x in markups]
    f = Forest(pages)
    keep = model.marginals(f)[0] >= 0.5
    return [p.text(keep[a:z]) for p, a, z in zip(pages, f.at[:-1], f.at[1:], strict=True)]


def extract(pages: DataFrame, model: TreeModel | None = None) -> DataFrame:
    """page_id, url, text, n_chars of every page."""
    model = model or trained()

    def run(batches):
        for b in ta.pieces(batches, 2, 500_000):
            texts = main_texts(b.column(2).to_pylist(), model)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return bounded_batches(pages.selectExpr("CAST(page_id AS BIGINT) AS page_id", "url", "html")).mapInArrow(run, "page_id long, url string, text string, n_chars long")
