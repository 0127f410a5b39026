"""Quality rules: counted rules of a text, and a linear-chain model of its lines.

Base rules count words, symbols, repeated lines and words in repeated windows of
five. Beside them, a conditional random field reads the text's lines in order:
each line shows a handful of yes-or-no features, weights score "content" and
"boilerplate" for them, and a transition table scores neighbouring labels. The
Viterbi path labels every line; the share of word characters on content lines
decides whether the text stays.

The field is fitted by its exact log likelihood (forward-backward sums) to a
bounded sample of labelled texts (``SAMPLE`` rows). Labels are given for whole
texts, so the lines of a good text count as content and those of a bad one as
boilerplate; for sequences whose labels change, runs of lines of good and bad texts
are spliced in turn (``RUN`` lines on average), each run in its own order. The field
learns from these mixed sequences and from the whole texts. Labelling covers every
row and every line.

Null texts count as empty; texts without words fail the base rules. With no
labelled rows of either kind every line counts as content. Lines without a word
take no part. Equal texts get equal results; repeated rows repeat.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from frontier.llm.common import map_columns
from frontier.llm.quality import labelled_sample

SAMPLE = 4_000
SEGMENT = 64
RUN = 4
CONTENT_SHARE = 0.5
LEAST_WORDS = 10
MOST_REPEATED = 20
WINDOW = 5

SYMBOLS = re.compile(r"[#*$%&|<>]")
_CLASS = np.zeros(256, np.uint8)
_CLASS[97:123] = 1
_CLASS[65:91] = 2
_CLASS[48:58] = 3
_CLASS[[ord(c) for c in "#*$%&<>"]] = 4
_CLASS[ord("|")] = 5
_CLASS[ord("!")] = 6
_CLASS[128:] = 1
#: Upper ends of the bins that each line number falls into, one feature a bin.
_BINS = {
    "words": (1.5, 3.5, 8.5, 20.5, 60.5),
    "word_length": (3.0, 5.0, 7.0, 10.0),
    "upper": (0.02, 0.1, 0.3, 0.6),
    "symbols": (0.001, 0.02, 0.08),
    "pipes": (0.05, 0.3),
    "bangs": (0.001, 0.02),
    "digits": (0.001, 0.05, 0.3),
    "stutter": (0.01, 0.3),
    "marked": (0.05, 0.5),
    "seen": (0.5,),
}
_EDGES = [np.array(b) for b in _BINS.values()]
_OFFSETS = np.cumsum([0] + [len(e) + 1 for e in _EDGES])
N_FEATURES = int(_OFFSETS[-1])


def repeated_words(words: list[bytes]) -> int:
    """Words that lie in a window of five found at least twice in the text."""
    n = len(words) - WINDOW + 1
    if n < 2:
        return 0
    ids = np.fromiter(map(hash, words), np.int64, len(words)).view(np.uint64)
    mixed = np.zeros(n, np.uint64)
    for i in range(WINDOW):
        mixed = (mixed ^ ids[i : n + i]) * np.uint64(0x9E3779B97F4A7C15)
        mixed ^= mixed >> np.uint64(29)
    ordered = np.sort(mixed)
    twice = ordered[1:][ordered[1:] == ordered[:-1]]
    if not len(twice):
        return 0
    again = np.isin(mixed, twice)
    edge = np.zeros(len(words) + 1, np.int64)
    edge[:n] += again
    edge[WINDOW : WINDOW + n] -= again
    return int((edge.cumsum() > 0).sum())


def counts(text: str) -> tuple[int, int, int, int, int]:
    """Words, word characters, symbols, repeated lines, repeated words."""
    data = text.encode()
    words = data.split()
    characters = len(text) - sum(map(text.count, " \t\n\v\f\r"))
    symbols = len(SYMBOLS.findall(text))
    lines = [x for x in data.split(b"\n") if x.split()]
    return len(words), characters, symbols, len(lines) - len(set(lines)), repeated_words(words)


def line_features(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Feature numbers (one per bin family) and word characters of the text's
    lines that have a word."""
    lines = [(line, words) for line in text.encode().split(b"\n") if (words := line.split())]
    out, weight = np.zeros((len(lines), len(_BINS))), np.zeros(len(lines))
    seen: set[bytes] = set()
    for i, (line, words) in enumerate(lines):
        n = len(words)
        kinds = np.bincount(_CLASS[np.frombuffer(line, np.uint8)], minlength=7)
        size = sum(map(len, words))
        letters = max(1, kinds[1] + kinds[2])
        out[i] = (
            n, size / n, kinds[2] / letters, (kinds[4] + kinds[5]) / size, kinds[5] / n, kinds[6] / size, kinds[3] / size,
            sum(map(bytes.__eq__, words, words[1:])) / n, sum(w[-1] in b"#*$%&|<>!" for w in words) / n, line in seen,
        )
        seen.add(line)
        weight[i] = size - np.count_nonzero(np.frombuffer(line, np.uint8) & 0xC0 == 0x80)
    bins = np.stack([np.searchsorted(e, out[:, j]) + _OFFSETS[j] for j, e in enumerate(_EDGES)], 1) if len(lines) else np.zeros((0, len(_BINS)), int)
    return bins, weight


@dataclass
class LineModel:
    """Weights of label 1 (content) against 0 per feature; start and transition scores."""

    weights: np.ndarray
    start: np.ndarray
    steps: np.ndarray

    def label(self, bins: np.ndarray) -> np.ndarray:
        """The best label sequence; ties go to content."""
        n = len(bins)
        emitted = self.weights[bins].sum(1)
        best = np.array([self.start[0], self.start[1] + emitted[0]])
        back = np.zeros((n, 2), np.int8)
        for i in range(1, n):
            ways = best[:, None] + self.steps
            back[i] = ways[1] >= ways[0]
            best = ways.max(0)
            best[1] += emitted[i]
        path = np.zeros(n, np.int8)
        path[-1] = best[1] >= best[0]
        for i in range(n - 1, 0, -1):
            path[i - 1] = back[i, path[i]]
        return path

    def content_share(self, text: str) -> float:
        bins, weight = line_features(text)
        return float(weight[self.label(bins) == 1].sum() / weight.sum()) if len(bins) else 0.0


def spliced(sequences: list[tuple[np.ndarray, int]], seed: int = 1) -> list[tuple[np.ndarray, np.ndarray]]:
    """(features, label of each line): the texts themselves, and as many mixed ones
    in which runs of lines of a good and of a bad text take turns."""
    r = np.random.default_rng(seed)
    of_label = [[b for b, y in sequences if y == c] for c in (0, 1)]
    out = [(b, np.full(len(b), y)) for b, y in sequences]
    if not all(of_label):
        return out
    for k in range(max(map(len, of_label))):
        pair = [own[k % len(own)] for own in of_label]
        at, turn, bins, gold = [0, 0], int(r.integers(2)), [], []
        while at[turn] < len(pair[turn]):
            upto = at[turn] + int(r.geometric(1 / RUN))
            bins.append(pair[turn][at[turn] : upto])
            gold.append(np.full(len(bins[-1]), turn))
            at[turn], turn = upto, 1 - turn
        out.append((np.concatenate(bins), np.concatenate(gold)))
    return out


def fit(sequences: list[tuple[np.ndarray, np.ndarray]], *, steps: int = 120, rate: float = 0.1, ridge: float = 1e-3) -> LineModel:
    """Gradient ascent on the log likelihood over segments of at most 64 lines,
    all segments at once."""
    parts = [(b[a : a + SEGMENT], y[a : a + SEGMENT]) for b, y in sequences for a in range(0, len(b), SEGMENT)]
    model = LineModel(np.zeros(N_FEATURES), np.zeros(2), np.zeros((2, 2)))
    if len(np.unique(np.concatenate([y for _, y in parts] or [np.zeros(0)]))) < 2:
        return model
    m, length = len(parts), max(len(b) for b, _ in parts)
    bins = np.zeros((m, length, len(_BINS)), np.int64)
    mask = np.zeros((m, length), bool)
    gold = np.zeros((m, length), np.int64)
    for i, (b, y) in enumerate(parts):
        bins[i, : len(b)], mask[i, : len(b)], gold[i, : len(b)] = b, True, y
    of_class = np.array([(gold[:, 0] == c).sum() for c in (0, 1)])
    weight = (m / (2 * np.maximum(1, of_class)))[gold[:, 0]]
    flat = np.concatenate([model.weights, model.start, model.steps.ravel()])
    moment, square = np.zeros_like(flat), np.zeros_like(flat)
    for t in range(1, steps + 1):
        w, start, trans = flat[:N_FEATURES], flat[N_FEATURES : N_FEATURES + 2], flat[N_FEATURES + 2 :].reshape(2, 2)
        scores = np.zeros((m, length, 2))
        scores[..., 1] = w[bins].sum(2)
        forward, backward = np.zeros((m, length, 2)), np.zeros((m, length, 2))
        forward[:, 0] = start + scores[:, 0]
        for i in range(1, length):
            after = np.logaddexp(forward[:, i - 1, 0, None] + trans[0], forward[:, i - 1, 1, None] + trans[1]) + scores[:, i]
            forward[:, i] = np.where(mask[:, i, None], after, forward[:, i - 1])
        for i in range(length - 2, -1, -1):
            ahead = backward[:, i + 1] + scores[:, i + 1]
            before = np.logaddexp(trans[:, 0] + ahead[:, :1], trans[:, 1] + ahead[:, 1:])
            backward[:, i] = np.where(mask[:, i + 1, None], before, 0)
        total = np.logaddexp(forward[:, -1, 0], forward[:, -1, 1])
        posterior = np.exp(forward + backward - total[:, None, None]) * mask[..., None]
        off = (gold - posterior[..., 1]) * mask * weight[:, None]
        gradient = np.zeros_like(flat)
        gradient[:N_FEATURES] = np.bincount(bins.ravel(), np.repeat(off.ravel(), len(_BINS)), N_FEATURES)
        gradient[N_FEATURES : N_FEATURES + 2] = [(((gold[:, 0] == c) - posterior[:, 0, c]) * weight).sum() for c in (0, 1)]
        both = mask[:, 1:] & mask[:, :-1]
        for a in (0, 1):
            for b in (0, 1):
                expected = np.exp(forward[:, :-1, a] + trans[a, b] + scores[:, 1:, b] + backward[:, 1:, b] - total[:, None]) * both
                seen = (gold[:, :-1] == a) & (gold[:, 1:] == b) & both
                gradient[N_FEATURES + 2 + 2 * a + b] = ((seen - expected).sum(1) * weight).sum()
        gradient = gradient / m - ridge * flat
        moment, square = 0.9 * moment + 0.1 * gradient, 0.99 * square + 0.01 * gradient**2
        flat = flat + rate * (moment / (1 - 0.9**t)) / (np.sqrt(square / (1 - 0.99**t)) + 1e-8)
    return LineModel(flat[:N_FEATURES], flat[N_FEATURES : N_FEATURES + 2], flat[N_FEATURES + 2 :].reshape(2, 2))


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> LineModel:
    rows = labelled_sample(docs, labels, "quality", F.lit(True), sample)

    def work(batch: dict[str, list]) -> dict[str, list]:
        return {
            "doc_id": batch["doc_id"],
            "label": batch["label"],
            "bins": [line_features(text or "")[0].ravel().tolist() for text in batch["text"]],
        }

    got = map_columns(rows, "doc_id long, label int, bins array<int>", work).orderBy("doc_id", "bins").limit(sample).toArrow().to_pylist()
    return fit(spliced([(np.array(r["bins"], int).reshape(-1, len(_BINS)), r["label"]) for r in got if r["bins"]]))


def apply_rules(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(doc_id, counts, base_failed, content_share, kept) per row of ``docs``."""
    model = train(docs, labels)

    def work(batch: dict[str, list]) -> dict[str, list]:
        out: dict[str, list] = {"doc_id": batch["doc_id"]}
        numbers = [counts(text or "") for text in batch["text"]]
        for i, name in enumerate(("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")):
            out[name] = [x[i] for x in numbers]
        out["base_failed"] = [n < LEAST_WORDS or 100 * again > MOST_REPEATED * n for n, *_, again in numbers]
        out["content_share"] = [model.content_share(text or "") for text in batch["text"]]
        out["kept"] = [not failed and share >= CONTENT_SHARE for failed, share in zip(out["base_failed"], out["content_share"])]
        return out

    return map_columns(
        docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"),
        "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, content_share double",
        work,
    )
