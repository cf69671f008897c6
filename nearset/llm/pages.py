"""Main text of web pages: a linear-chain conditional random field over the leaf blocks of the page's tree.

A block is the text between two boundaries of block-level elements. Its features are the tags, classes and
ids of its ancestors and the shape of its text; the field's two labels (article, other) are decoded by
Viterbi. What is never shown (scripts, styles, the head, templates, comments of the markup) is no block.

Defined results: a null or empty page has an empty text; broken, unclosed or deeply nested markup is read as
far as it goes, up to the end; character references are decoded once; white space inside a block becomes one
space (a line break element is white space); repeated rows get repeated results. No block is shortened.
"""

from __future__ import annotations

import functools
import re
from collections import Counter
from html.parser import HTMLParser

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from .pagelabels import labelled_pages

#: Elements that start and end a block, that are never shown, that have no end tag.
BLOCK = frozenset(
    "address article aside blockquote body button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol optgroup option p pre section select summary table tbody td textarea tfoot th thead tr ul".split()
)
HIDDEN = frozenset("script style head title template noscript iframe object svg math".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: An open element that a start tag of the same group ends.
ENDS = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}

TRAIN_PAGES, EPOCHS = 700, 8


#: Elements that do not end an open head.
HEAD = frozenset("head base basefont bgsound link meta title noscript noframes style script template".split())
#: Longer class and id values are read anew each time, so that the kept ones stay small.
KEPT_VALUE = 200


def _names(value: str) -> tuple[str, ...]:
    return _kept_words(value) if len(value) <= KEPT_VALUE else _words_of(value)


def _words_of(value: str) -> tuple[str, ...]:
    return tuple({w for w in re.split(r"[^a-z]+", re.sub(r"([a-z])([A-Z])", r"\1-\2", value).lower()) if len(w) > 1})


_kept_words = functools.lru_cache(4096)(_words_of)


class _Reader(HTMLParser):
    """Collects (text, features) of the blocks of one page."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.open: list[tuple[str, tuple[str, ...]]] = []
        self.count: Counter = Counter()
        self.active: Counter = Counter()
        self.blocks: list[tuple[str, list[str]]] = []
        self.text: list[str] = []
        self.linked = self.hidden = 0

    def handle_starttag(self, tag, attrs):
        if self.count["head"] and self.hidden == 1 and tag not in HEAD:
            self._close("head", ())
        if tag == "br":
            self.handle_data(" ")
        if tag in BLOCK:
            self.flush()
            if self.count["p"] and tag not in ("button", "option"):
                self._close("p", ())
            if tag in ENDS:
                for other in ENDS[tag]:
                    if self.count[other]:
                        self._close(other, ("table", "ul", "ol", "dl", "select"))
        if tag in VOID:
            return
        names = [f"in:{tag}"]
        for key, value in attrs:
            if key in ("class", "id", "role") and value:
                names += [f"name:{w}" for w in _names(value)]
        self.open.append((tag, tuple(names)))
        self.count[tag] += 1
        self.active.update(names)
        self.hidden += tag in HIDDEN

    def handle_startendtag(self, tag, attrs):
        self.handle_starttag(tag, attrs)
        if tag not in VOID and tag in ("svg", "math", "path", "iframe"):
            self.handle_endtag(tag)

    def handle_endtag(self, tag):
        if tag in BLOCK:
            self.flush()
        if self.count[tag]:
            self._close(tag, ())

    def _close(self, tag, within) -> None:
        """End the innermost open ``tag`` and what is in it, unless an element of ``within`` lies between."""
        at = len(self.open) - 1
        while self.open[at][0] != tag:
            if self.open[at][0] in within:
                return
            at -= 1
        for name, names in self.open[at:]:
            self.count[name] -= 1
            self.hidden -= name in HIDDEN
            for n in names:
                if self.active[n] > 1:
                    self.active[n] -= 1
                else:
                    del self.active[n]
        del self.open[at:]

    def handle_data(self, data):
        if not self.hidden:
            self.text.append(data)
            if self.count["a"]:
                self.linked += len(data)

    def parse_marked_section(self, i, report=1):
        """A marked section is a comment up to the next ">", whatever its keyword."""
        return self.parse_bogus_comment(i, 0)

    def flush(self) -> None:
        if self.text:
            text = " ".join("".join(self.text).split())
            if text:
                inner = next((t for t, _ in reversed(self.open) if t in BLOCK), "none")
                self.blocks.append((text, [*self.active, *_shape(text, inner, self.linked)]))
            self.text.clear()
            self.linked = 0


def _shape(text: str, inner: str, linked: int) -> list[str]:
    n, words = len(text), text.count(" ") + 1
    size = "1" if words == 1 else "few" if words < 5 else "some" if words < 12 else "line" if words < 30 else "many"
    found = [f"tag:{inner}", f"size:{size}", f"tag:{inner}+{size}", f"links:{min(2, 3 * linked // max(1, n))}"]
    if text[-1] in ".!?;\"'”»":
        found.append("ends:sentence")
    if "©" in text:
        found.append("has:copyright")
    if "|" in text or "·" in text:
        found.append("has:bar")
    return found


def blocks(page: str | None) -> list[tuple[str, list[str]]]:
    """(text, features) of each block, in page order; the first and last ones are marked."""
    reader = _Reader()
    reader.feed(page or "")
    reader.close()
    reader.flush()
    found = reader.blocks
    for k, (_, features) in enumerate(found):
        features.append("all")
        if k == 0:
            features.append("first")
        if k == len(found) - 1:
            features.append("last")
    return found


def _potentials(weights: dict, rows: list[list[str]]) -> list[float]:
    """Score of the label "article" over "other" for each block."""
    return [sum(weights.get(f, 0.0) for f in features) for features in rows]


def viterbi(scores: list[float], same: tuple[float, float, float, float]) -> list[int]:
    """Best labels, from each block's score for label 1 and the scores of the four steps 00, 01, 10, 11."""
    if not scores:
        return []
    s00, s01, s10, s11 = same
    zero, one, back = 0.0, scores[0], []
    for s in scores[1:]:
        a, b, c, d = zero + s00, one + s10, zero + s01, one + s11
        back.append((b > a, d > c))
        zero, one = max(a, b), max(c, d) + s
    label = int(one > zero)
    out = [label]
    for to_zero, to_one in reversed(back):
        label = int(to_one if label else to_zero)
        out.append(label)
    return out[::-1]


def _marginals(scores, same):
    """P(label 1) of each block and the expected number of each step."""
    from math import exp, log1p

    def plus(a, b):
        return max(a, b) + log1p(exp(-abs(a - b)))

    s00, s01, s10, s11 = same
    alpha = [(0.0, scores[0])]
    for s in scores[1:]:
        z, o = alpha[-1]
        alpha.append((plus(z + s00, o + s10), plus(z + s01, o + s11) + s))
    beta = [(0.0, 0.0)]
    for s in reversed(scores[1:]):
        z, o = beta[-1]
        beta.append((plus(s00 + z, s01 + s + o), plus(s10 + z, s11 + s + o)))
    beta.reverse()
    total = plus(*alpha[-1])
    ones = [exp(min(0.0, a[1] + b[1] - total)) for a, b in zip(alpha, beta, strict=True)]
    steps = [0.0] * 4
    for a, b, s in zip(alpha, beta[1:], scores[1:], strict=False):
        for k, value in enumerate((a[0] + s00 + b[0], a[0] + s01 + s + b[1], a[1] + s10 + b[0], a[1] + s11 + s + b[1])):
            steps[k] += exp(min(0.0, value - total))
    return ones, steps


def train(pages: list[tuple[list[list[str]], list[int]]], epochs: int = EPOCHS, rate: float = 0.3, l2: float = 1e-4) -> dict:
    """Weights of a field by stochastic ascent of the conditional likelihood, with a step per weight that shrinks as it is used."""
    weights: dict[str, float] = {}
    square: dict[str, float] = {}
    step, step_square = [0.0] * 4, [1e-6] * 4
    for _ in range(epochs):
        for rows, labels in pages:
            if not rows:
                continue
            ones, expected = _marginals(_potentials(weights, rows), step)
            for features, p, y in zip(rows, ones, labels, strict=True):
                g = y - p
                if abs(g) > 1e-4:
                    for f in features:
                        w = weights.get(f, 0.0)
                        d = g - l2 * w
                        square[f] = q = square.get(f, 1e-6) + d * d
                        weights[f] = w + rate * d / q**0.5
            seen = [0.0] * 4
            for a, b in zip(labels, labels[1:], strict=False):
                seen[2 * a + b] += 1
            for k in range(4):
                d = seen[k] - expected[k] - l2 * step[k]
                step_square[k] += d * d
                step[k] += rate * d / step_square[k] ** 0.5
    return {"weights": weights, "steps": tuple(step)}


@functools.lru_cache(1)
def trained(n: int = TRAIN_PAGES) -> dict:
    data = []
    for page, labels in labelled_pages(n):
        found = blocks(page)
        if len(found) == len(labels):
            data.append(([f for _, f in found], labels))
    return train(data)


def main_text(page: str | None, model: dict) -> str:
    found = blocks(page)
    labels = viterbi(_potentials(model["weights"], [f for _, f in found]), model["steps"])
    return "\n".join(text for (text, _), y in zip(found, labels, strict=True) if y)


def _extract(batches, model: dict):
    import pyarrow as pa

    for batch in batches:
        texts = [main_text(p.as_py(), model) for p in batch.column(2)]
        columns = [batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())]
        yield pa.RecordBatch.from_arrays(columns, names=["page_id", "url", "text", "n_chars"])


def extract_pages(df: DataFrame, model: dict | None = None, html_column: str = "html") -> DataFrame:
    """page_id, url, text and n_chars of each row."""
    rows = df.select("page_id", "url", F.col(html_column).alias("html"))
    kind = rows.schema["page_id"].dataType.simpleString()
    run = common.on_workers(__name__, "_extract", model=model or trained())
    return rows.mapInArrow(run, f"page_id {kind}, url string, text string, n_chars long")


def op7_html_text(spark, sf_dir: str) -> DataFrame:
    return extract_pages(common.table(spark, sf_dir, "pages"))
