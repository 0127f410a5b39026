"""Quality classifier: a generalised additive model with pairwise interactions.

Each feature of a text falls into a quantile bin; the model is one lookup table
per feature and one per chosen pair of features. Tables are learnt by cyclic
boosting: round after round, each feature in turn gets a shallow tree on its own
bins, fitted to the gradient that the tables so far leave, and the tree's leaf
values are added to the feature's table. Pairs are then chosen by how much of
the remaining gradient a two-way split of their bins explains, and boosted the
same way. A score is the logistic of an intercept plus looked-up values, so
scoring a batch is a few vectorised bin searches and additions.

Fitting reads a bounded sample of labelled rows (``SAMPLE`` rows, the least by
a hash of the id); scoring covers every row and its whole text.

Null texts count as empty. Without labelled rows (or with one class only) every
score is the share of label 1 with one row of each class added. Repeated rows
repeat; equal texts get equal scores.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from frontier.llm.common import crc_text, kept_rows, map_columns

SAMPLE = 16_000
FEATURES = (
    "log_words", "word_length", "upper", "symbols", "bangs", "digits", "distinct_words", "compression", "log_lines",
    "line_length", "repeated_lines", "stutter", "pipes", "stops", "high_bytes", "long_words", "marked_words",
)
THRESHOLD = 0.3

_CLASS = np.zeros(256, np.uint8)
_CLASS[97:123] = 1
_CLASS[65:91] = 2
_CLASS[48:58] = 3
_CLASS[[ord(c) for c in "#*$%&<>"]] = 4
_CLASS[ord("|")] = 5
_CLASS[ord("!")] = 6
_CLASS[[ord(c) for c in ".,;:?"]] = 7
_CLASS[128:] = 8
_MARKS = b"#*$%&|<>!"


def features(text: str | None) -> tuple[float, ...]:
    """The numbers of ``FEATURES`` over the whole text; all zero when it is empty."""
    data = (text or "").encode()
    words = data.split()
    if not words:
        return (0.0,) * len(FEATURES)
    count = np.bincount(_CLASS[np.frombuffer(data, np.uint8)], minlength=9)
    letters = max(1, count[1] + count[2])
    n, size = len(words), len(data)
    lengths = np.fromiter(map(len, words), np.int32, n)
    lines = [x for x in data.split(b"\n") if x.strip()]
    return (
        float(np.log1p(n)), float(lengths.mean()), count[2] / letters, (count[4] + count[5]) / size, count[6] / size,
        count[3] / size, len(set(words)) / n, len(zlib.compress(data, 1)) / size, float(np.log1p(len(lines))),
        float(np.log1p(size / len(lines))), 1 - len(set(lines)) / len(lines), sum(map(bytes.__eq__, words, words[1:])) / n,
        count[5] / n, count[7] / n, count[8] / size, float((lengths > 20).mean()), sum(w[-1] in _MARKS for w in words) / n,
    )


@dataclass
class AdditiveModel:
    intercept: float = 0.0
    edges: list[np.ndarray] = field(default_factory=list)
    tables: list[np.ndarray] = field(default_factory=list)
    pairs: list[tuple[int, int, np.ndarray]] = field(default_factory=list)
    coarse: list[np.ndarray] = field(default_factory=list)

    def score(self, x: np.ndarray) -> np.ndarray:
        total = np.full(len(x), self.intercept)
        for j, table in enumerate(self.tables):
            total += table[np.searchsorted(self.edges[j], x[:, j], side="right")]
        for i, j, table in self.pairs:
            total += table[np.searchsorted(self.coarse[i], x[:, i], side="right"), np.searchsorted(self.coarse[j], x[:, j], side="right")]
        return 1 / (1 + np.exp(-np.clip(total, -30, 30)))


def _edges(column: np.ndarray, bins: int) -> np.ndarray:
    return np.unique(np.quantile(column, np.arange(1, bins) / bins))


def _shallow_tree(g: np.ndarray, h: np.ndarray, leaves: int, smooth: float) -> np.ndarray:
    """Leaf values by bin of a tree grown best split first over ordered bins."""
    spans, values = [(0, len(g))], np.zeros(len(g))

    def best(a: int, b: int) -> tuple[float, int]:
        if b - a < 2:
            return 0.0, a
        gl, hl = np.cumsum(g[a:b])[:-1], np.cumsum(h[a:b])[:-1]
        gs, hs = g[a:b].sum(), h[a:b].sum()
        gain = gl**2 / (hl + smooth) + (gs - gl) ** 2 / (hs - hl + smooth) - gs**2 / (hs + smooth)
        k = int(gain.argmax())
        return float(gain[k]), a + k + 1

    while len(spans) < leaves:
        gain, at, span = max((*best(*span), span) for span in spans)
        if gain <= 1e-9:
            break
        spans.remove(span)
        spans += [(span[0], at), (at, span[1])]
    for a, b in spans:
        values[a:b] = g[a:b].sum() / (h[a:b].sum() + smooth)
    return values


def _quadrants(g: np.ndarray, h: np.ndarray, smooth: float) -> tuple[float, np.ndarray]:
    """The best pair of cuts over a two-way table, and its four leaf values."""
    if min(g.shape) < 2:
        return 0.0, np.zeros_like(g)
    gc, hc = g.cumsum(0).cumsum(1), h.cumsum(0).cumsum(1)

    def sides(c: np.ndarray) -> tuple[np.ndarray, ...]:
        """Sums over the four quadrants of every pair of inner cuts."""
        inner, right, below = c[:-1, :-1], c[:-1, -1:], c[-1:, :-1]
        return inner, right - inner, below - inner, c[-1, -1] - right - below + inner

    total = sum(gq**2 / (hq + smooth) for gq, hq in zip(sides(gc), sides(hc)))
    total = total - gc[-1, -1] ** 2 / (hc[-1, -1] + smooth)
    i, j = np.unravel_index(int(total.argmax()), total.shape)
    values = np.zeros_like(g)
    for rows in (slice(0, i + 1), slice(i + 1, None)):
        for columns in (slice(0, j + 1), slice(j + 1, None)):
            values[rows, columns] = g[rows, columns].sum() / (h[rows, columns].sum() + smooth)
    return float(total[i, j]), values


def fit(
    x: np.ndarray, y: np.ndarray, *, bins: int = 32, coarse_bins: int = 8, rounds: int = 150, pair_rounds: int = 60,
    pairs: int = 6, leaves: int = 3, rate: float = 0.15, smooth: float = 2.0,
) -> AdditiveModel:
    """Cyclic boosting of single features, then of the chosen pairs."""
    share = (y.sum() + 1) / (len(y) + 2)
    model = AdditiveModel(intercept=float(np.log(share / (1 - share))))
    if len(y) < 20 or y.min() == y.max():
        return model
    d = x.shape[1]
    model.edges, model.coarse = [_edges(x[:, j], bins) for j in range(d)], [_edges(x[:, j], coarse_bins) for j in range(d)]
    place = [np.searchsorted(model.edges[j], x[:, j], side="right") for j in range(d)]
    model.tables = [np.zeros(len(e) + 1) for e in model.edges]
    total = np.full(len(y), model.intercept)

    def slopes() -> tuple[np.ndarray, np.ndarray]:
        p = 1 / (1 + np.exp(-total))
        return y - p, p * (1 - p)

    for _ in range(rounds):
        for j in range(d):
            g, h = slopes()
            size = len(model.tables[j])
            step = rate * _shallow_tree(np.bincount(place[j], g, size), np.bincount(place[j], h, size), leaves, smooth)
            model.tables[j] += step
            total += step[place[j]]
    rough = [np.searchsorted(model.coarse[j], x[:, j], side="right") for j in range(d)]

    def two_way(i: int, j: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        shape = (len(model.coarse[i]) + 1, len(model.coarse[j]) + 1)
        cell = rough[i] * shape[1] + rough[j]
        g, h = slopes()
        return cell, *(np.bincount(cell, v, shape[0] * shape[1]).reshape(shape) for v in (g, h))

    gains = sorted(((_quadrants(*two_way(i, j)[1:], smooth)[0], i, j) for i in range(d) for j in range(i)), reverse=True)
    chosen = [(i, j) for gain, i, j in gains[:pairs] if gain > 0]
    tables = [np.zeros((len(model.coarse[i]) + 1, len(model.coarse[j]) + 1)) for i, j in chosen]
    for _ in range(pair_rounds):
        for (i, j), table in zip(chosen, tables):
            cell, g, h = two_way(i, j)
            step = rate * _quadrants(g, h, smooth)[1]
            table += step
            total += step.ravel()[cell]
    model.pairs = [(i, j, table) for (i, j), table in zip(chosen, tables)]
    return model


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, usable: F.Column, sample: int) -> DataFrame:
    """(doc_id, text, label) of at most ``sample`` labelled rows, the least by a
    hash of the id; ids without a row in ``docs`` fall away. The joined side is
    bounded by ``sample`` rows of two numbers, so it may be broadcast."""
    chosen = (
        labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("label"))
        .where(F.col("doc_id").isNotNull() & F.col("label").isNotNull() & usable)
        .groupBy("doc_id").agg(F.max("label").alias("label"))
        .orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    )
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(chosen), "doc_id")


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", sample: int = SAMPLE) -> AdditiveModel:
    """The model of the labelled rows that are not held out."""
    rows = labelled_sample(docs, labels, label, crc_text(F.col("doc_id")) % 5 != 0, sample)

    def work(batch: dict[str, list]) -> dict[str, list]:
        return {"doc_id": batch["doc_id"], "label": batch["label"], "x": [list(features(text)) for text in batch["text"]]}

    got = map_columns(rows, "doc_id long, label int, x array<double>", work).orderBy("doc_id", "x").limit(sample).toArrow()
    x = np.array(got["x"].to_pylist(), float).reshape(-1, len(FEATURES))
    return fit(x, np.array(got["label"].to_pylist(), float))


def score(docs: DataFrame, model: AdditiveModel, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``keep`` columns, then score and predicted, per row."""

    def work(batch: dict[str, list]) -> dict[str, list]:
        x = np.array([features(text) for text in batch["text"]]).reshape(-1, len(FEATURES))
        p = model.score(x)
        return batch | {"score": p.tolist(), "predicted": (p >= THRESHOLD).astype(int).tolist()}

    rows = docs.select(*dict.fromkeys((*keep, "text")))
    ddl = ", ".join(f"`{c}` {rows.schema[c].dataType.simpleString()}" for c in keep)
    return map_columns(rows, f"{ddl}, score double, predicted int", work)


def classify(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(doc_id, held_out, score, predicted) per row of ``docs``."""
    scored = score(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), train(docs, labels))
    held = F.coalesce(crc_text(F.col("doc_id")) % 5 == 0, F.lit(False))
    return scored.select("doc_id", held.alias("held_out"), "score", "predicted")


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows that the classifier does not reject, columns as they were."""
    model = train(docs, labels)
    return kept_rows(docs, lambda texts: (model.score(np.array([features(t) for t in texts]).reshape(-1, len(FEATURES))) >= THRESHOLD).tolist())
