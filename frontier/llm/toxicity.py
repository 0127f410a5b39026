"""Toxicity: a lexicon trie met by Levenshtein automata, and context windows.

The lexicon is learnt from labelled rows: words, and stems that take any ending,
that are far more frequent in toxic texts than in others. It becomes a trie. A
word is read by the product of the trie with the Levenshtein automata of all
its terms: a state is the set of (trie node, edits so far) that the letters read
so far can have reached, so one pass over a word finds the nearest term within
the edits that the term's length allows. States and steps are made when first
needed and kept, which turns the product into a deterministic automaton.

Each hit is then weighed by its window of neighbouring words: inside quotation
marks or behind a verb of reporting it counts as quotation, else as abuse, more
so beside a form of address. A logistic model of few numbers, fitted to the same
labelled rows, turns the weighed hits of a text into its score.

Fitting reads a bounded sample (``SAMPLE`` rows); scoring covers every row and
its whole text. Null texts count as empty; texts without a hit, empty ones
included, get the model's base score. Equal texts get equal scores; repeated
rows repeat.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from frontier.llm.common import crc_text, cut, kept_rows, map_columns
from frontier.llm.quality import labelled_sample

SAMPLE = 12_000
THRESHOLD = 0.3
WINDOW = 4
LEAST_ODDS = 3.5
LEAST_TEXTS = 3

# Verbs of reporting and forms of address in the four languages.
REPORTING = frozenset("said says called quoted quote wrote reported word term sagte schrieb nannte wort dit disait appelait mot dijo llamó palabra".split())
ADDRESS = frozenset("you your youre u du dich dein sie ihr tu te toi ton vous votre usted tú ti tus vosotros".split())
OPENING, CLOSING = "\"“„«‹'‘", "\"”“»›'’"

WORD = re.compile(r"[^\W\d_]+")


class TermAutomaton:
    """Words against terms; a term is (letters, takes any ending, edits allowed)."""

    def __init__(self, terms: list[tuple[str, bool, int]]):
        self.children: list[dict[str, int]] = [{}]
        self.ends: list[list[int]] = [[]]
        self.reach = [0]
        self.terms = terms
        for number, (letters, _, edits) in enumerate(terms):
            node = 0
            for letter in letters:
                self.reach[node] = max(self.reach[node], edits)
                if letter not in self.children[node]:
                    self.children[node][letter] = len(self.children)
                    self.children.append({})
                    self.ends.append([])
                    self.reach.append(0)
                node = self.children[node][letter]
            self.reach[node] = max(self.reach[node], edits)
            self.ends[node].append(number)
        self.states: dict[frozenset, int] = {}
        self.sets: list[frozenset] = []
        self.steps: list[dict[str, int]] = []
        self.results: list[tuple[int, int] | None] = []
        self.sticky: list[tuple[int, int] | None] = []
        self.start = self._state(self._closed({0: 0}))

    def _closed(self, reached: dict[int, int]) -> frozenset:
        """With letters of the term left out; fewest edits per node."""
        todo = list(reached)
        while todo:
            node = todo.pop()
            for child in self.children[node].values():
                edits = reached[node] + 1
                if edits <= self.reach[child] and edits < reached.get(child, 99):
                    reached[child] = edits
                    todo.append(child)
        return frozenset(reached.items())

    def _state(self, reached: frozenset) -> int:
        if reached not in self.states:
            self.states[reached] = len(self.sets)
            self.sets.append(reached)
            self.steps.append({})
            found = [(edits, number) for node, edits in reached for number in self.ends[node] if edits <= self.terms[number][2]]
            self.results.append(min(found)[::-1] if found else None)
            whole = [(edits, number) for edits, number in found if self.terms[number][1] and edits == 0]
            self.sticky.append(min(whole)[::-1] if whole else None)
        return self.states[reached]

    def _step(self, state: int, letter: str) -> int:
        reached: dict[int, int] = {}

        def reach(node: int, edits: int) -> None:
            if edits <= self.reach[node] and edits < reached.get(node, 99):
                reached[node] = edits

        for node, edits in self.sets[state]:
            reach(node, edits + 1)
            for own, child in self.children[node].items():
                reach(child, edits + (own != letter))
        after = self._state(self._closed(reached))
        self.steps[state][letter] = after
        return after

    def find(self, word: str) -> tuple[int, int] | None:
        """(term, edits) of the nearest term, the first of equal ones; None if
        no term is within its edits. A stem met exactly covers any ending."""
        state, steps = self.start, self.steps
        if len(steps) > 200_000:  # the kept automaton stays bounded
            self.states, self.sets, self.steps, self.results, self.sticky = {}, [], [], [], []
            state = self.start = self._state(self._closed({0: 0}))
            steps = self.steps
        met = None
        for letter in word:
            after = steps[state].get(letter)
            state = self._step(state, letter) if after is None else after
            if not self.sets[state]:
                return met
            if self.sticky[state] is not None and met is None:
                met = self.sticky[state]
        result = self.results[state]
        return result if met is None or result is not None and result[1] == 0 else met


@dataclass
class ToxicityModel:
    terms: list[tuple[str, bool, int]] = field(default_factory=list)
    weights: list[tuple[float, float]] = field(default_factory=list)
    coefficients: list[float] = field(default_factory=lambda: [0.0])
    _automaton: TermAutomaton | None = None
    _known: dict = field(default_factory=dict)

    def __getstate__(self) -> dict:
        return self.__dict__ | {"_automaton": None, "_known": {}}

    def hit(self, word: str) -> tuple[int, int] | None:
        known = self._known
        if word in known:
            return known[word]
        if self._automaton is None:
            self._automaton = TermAutomaton(self.terms)
        if len(known) > 400_000:
            known.clear()
        found = known[word] = self._automaton.find(word)
        return found

    def hits(self, text: str) -> list[tuple[int, int, bool, bool]]:
        """(term, edits, quoted, addressed) of every hit in the text."""
        lowered = text.lower()
        words = set(WORD.findall(lowered))
        hit = {w for w in words if self.hit(w) is not None}
        if not hit:
            return []
        spans = [(m.start(), m.end(), m[0]) for m in WORD.finditer(lowered)]
        out = []
        for i, (start, end, word) in enumerate(spans):
            if word in hit:
                near = {w for _, _, w in spans[max(0, i - WINDOW) : i + WINDOW + 1]}
                left, right = lowered[spans[max(0, i - WINDOW)][0] : start], lowered[end : spans[min(len(spans) - 1, i + WINDOW)][1]]
                marked = any(c in left for c in OPENING) and any(c in right for c in CLOSING)
                out.append((*self.hit(word), marked or bool(near & REPORTING), bool(near & ADDRESS)))
        return out

    def numbers(self, text: str | None) -> list[float]:
        """What the logistic model sees: weight of abuse and of quotation, both
        as the largest and as a damped sum, density, address, and a constant."""
        found = self.hits(text or "")
        abuse, quoted, addressed = [0.0], [0.0], 0
        for term, edits, quote, address in found:
            (quoted if quote else abuse).append(self.weights[term][edits > 0])
            addressed += address and not quote
        words = 1 + len(text or "") / 6
        return [1.0, max(abuse), math.log1p(max(0.0, sum(abuse))), max(quoted), math.log1p(max(0.0, sum(quoted))), min(1.0, 10 * len(found) / words), math.log1p(addressed)]

    def score(self, texts: list[str | None]) -> list[float]:
        if len(self.coefficients) == 1:
            return [1 / (1 + math.exp(-self.coefficients[0]))] * len(texts)
        total = np.array([self.numbers(text) for text in texts]).reshape(-1, 7) @ np.array(self.coefficients)
        return (1 / (1 + np.exp(-np.clip(total, -30, 30)))).tolist()


def grams(text: str) -> set[str]:
    """Distinct words, ended by a blank, and their beginnings of 4 to 9 letters."""
    out = set()
    for word in set(WORD.findall(text.lower())):
        if len(word) >= 4:
            out.add(word + " ")
            out.update(word[:k] for k in range(4, min(9, len(word)) + 1))
    return out


def edits_allowed(letters: str, open_ended: bool) -> int:
    return 0 if len(letters) < 5 or open_ended and len(letters) < 7 else 1 if len(letters) < 10 else 2


def choose_terms(toxic: dict[str, int], clean: dict[str, int], n_toxic: int, n_clean: int) -> list[tuple[str, bool]]:
    """Words and stems with strong odds: the shortest strong beginning, stretched
    while the longer one keeps nine tenths of its texts."""
    odds = lambda g: math.log((toxic[g] + 0.5) / (n_toxic + 1)) - math.log((clean.get(g, 0) + 0.5) / (n_clean + 1))
    strong = sorted((g for g, n in toxic.items() if n >= LEAST_TEXTS and odds(g) >= LEAST_ODDS), key=lambda g: (len(g), g))
    longer: dict[str, list[str]] = {}
    for g in strong:
        longer.setdefault(g[:-1], []).append(g)
    chosen: list[tuple[str, bool]] = []
    covered: set[str] = set()
    for g in strong:
        if any(g[:k] in covered for k in range(4, len(g) + 1)):
            continue
        covered.add(g)
        while more := [x for x in longer.get(g, []) if toxic[x] >= 0.9 * toxic[g]]:
            g = max(more, key=toxic.__getitem__)
        chosen.append((g.strip(), not g.endswith(" ")))
    return sorted(set(chosen), key=lambda t: (-toxic.get(t[0] + " " * (not t[1]), 0), t))


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, steps: int = 30) -> np.ndarray:
    w = np.zeros(x.shape[1])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        h = (x * (p * (1 - p))[:, None]).T @ x + ridge * np.eye(x.shape[1])
        w += np.linalg.solve(h, x.T @ (y - p) - ridge * w)
    return w




def train(docs: DataFrame, labels: DataFrame, label: str = "toxic", sample: int = SAMPLE) -> ToxicityModel:
    """Lexicon, term weights and logistic model of the rows not held out."""
    rows = cut(labelled_sample(docs, labels, label, crc_text(F.col("doc_id")) % 4 != 2, sample).dropDuplicates(["text", "label"]))
    sizes = {r["label"]: r["n"] for r in rows.groupBy("label").agg(F.count("*").alias("n")).collect()}
    n_toxic, n_clean = sizes.get(1, 0), sizes.get(0, 0)
    share = (n_toxic + 1) / (n_toxic + n_clean + 2)
    model = ToxicityModel(coefficients=[math.log(share / (1 - share))])
    if not n_toxic or not n_clean:
        return model

    def counted(batch: dict[str, list]) -> dict[str, list]:
        total: Counter = Counter()
        for text, label in zip(batch["text"], batch["label"]):
            total.update((g, label) for g in grams(text or ""))
        return {"gram": [g for g, _ in total], "label": [y for _, y in total], "n": list(total.values())}

    # Odds are taken where the grams are counted, so only strong ones are gathered:
    # at most those of the sample's toxic texts, and none is cut off.
    parts = map_columns(rows.select("text", "label"), "gram string, label int, n long", counted)
    of = lambda which: F.sum(F.when(F.col("label") == which, F.col("n")).otherwise(0))
    both = parts.groupBy("gram").agg(of(1).alias("toxic"), of(0).alias("clean")).where(F.col("toxic") >= LEAST_TEXTS)
    odds = F.log((F.col("toxic") + 0.5) / (n_toxic + 1)) - F.log((F.col("clean") + 0.5) / (n_clean + 1))
    strong = both.where(odds >= LEAST_ODDS - 1e-9).toArrow().to_pylist()
    toxic, clean = ({r["gram"]: r[which] for r in strong} for which in ("toxic", "clean"))
    model.terms = [(letters, wide, edits_allowed(letters, wide)) for letters, wide in choose_terms(toxic, clean, n_toxic, n_clean)]
    model.weights = [(1.0, 1.0)] * len(model.terms)

    def observed(batch: dict[str, list]) -> dict[str, list]:
        return {"label": batch["label"], "hits": [sorted({2 * t + (e > 0) for t, e, _, _ in model.hits(text or "")}) for text in batch["text"]]}

    seen = map_columns(rows.select("label", "text"), "label int, hits array<int>", observed)
    per = seen.select("label", F.explode("hits").alias("hit")).groupBy("hit", "label").agg(F.count("*").alias("n")).collect()
    n = {(r["hit"], r["label"]): r["n"] for r in per}

    def weight(hit: int) -> float:
        toxic_n, clean_n = n.get((hit, 1), 0), n.get((hit, 0), 0)
        if not toxic_n and not clean_n:
            return 2.0
        return min(6.0, max(-1.0, math.log((toxic_n + 0.5) / (n_toxic + 1)) - math.log((clean_n + 0.5) / (n_clean + 1))))

    model.weights = [(weight(2 * t), weight(2 * t + 1)) for t in range(len(model.terms))]

    def numbers(batch: dict[str, list]) -> dict[str, list]:
        return {"label": batch["label"], "x": [model.numbers(text) for text in batch["text"]]}

    got = map_columns(rows.select("label", "text"), "label int, x array<double>", numbers).limit(sample).toArrow()
    x = np.array(got["x"].to_pylist(), float)
    order = np.lexsort(x.T[::-1])
    model.coefficients = fit_logistic(x[order], np.array(got["label"].to_pylist(), float)[order]).tolist()
    return model


def score(docs: DataFrame, model: ToxicityModel, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``keep`` columns, then score and predicted, per row."""

    def work(batch: dict[str, list]) -> dict[str, list]:
        p = model.score(batch["text"])
        return batch | {"score": p, "predicted": [int(x >= THRESHOLD) for x in p]}

    rows = docs.select(*dict.fromkeys((*keep, "text")))
    ddl = ", ".join(f"`{c}` {rows.schema[c].dataType.simpleString()}" for c in keep)
    return map_columns(rows, f"{ddl}, score double, predicted int", work)


def classify(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(doc_id, held_out, score, predicted) per row of ``docs``."""
    scored = score(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), train(docs, labels))
    held = F.coalesce(crc_text(F.col("doc_id")) % 4 == 2, F.lit(False))
    return scored.select("doc_id", held.alias("held_out"), "score", "predicted")


def drop_toxic(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows that the model does not call toxic, columns as they were. Without
    labelled rows of both kinds nothing is known to be toxic, and all rows stay."""
    model = train(docs, labels)
    if len(model.coefficients) == 1:
        return docs
    return kept_rows(docs, lambda texts: [p < THRESHOLD for p in model.score(texts)])
