"""Secret scan: a battery of randomness tests over candidate strings.

Base rules find assignments of secret-like names, access key ids and long
hexadecimal runs. Beyond them, every other run of encoding letters, ended by an
equals sign that isn't padding, is a candidate, and so are its long parts between
slashes, hyphens and underscores: names, paths and addresses stand around keys.
A candidate's encoding is inferred (decimal, hexadecimal, base 32, letters of
one case, base 62, base 64). Three tests look at the run's symbols as numbers
of that alphabet:

* chi-squared statistic of the symbol counts against the uniform alphabet,
* runs above and below the middle of the alphabet,
* correlation of neighbouring symbols.

A key must agree with randomness in the combination of the three, and must be
distinguishable from ordinary writing: under the hypothesis "ordinary", the
chi-squared statistic follows a non-central law whose non-centrality grows
with the run's length, so a short run can never give a small p value. The
Benjamini-Hochberg rule over all candidates of a text then bounds the share of
false discoveries. Of a run and its parts, the run counts where it is found.

Nulls count as empty texts; empty texts have no spans. Each input row gives one
row, so repeated rows repeat. Positions are code points, ends exclusive.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from frontier.llm.common import ROWS_AT_ONCE, map_columns

# The base rules, their kinds in order, and least lengths.
ASSIGN = re.compile(r"""((?ai:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{16,}")
KINDS = ("assign", "access", "hex", "random")
ASSIGN_LEAST, ACCESS_LEAST = 12, 18
NAMES = ("password", "passwd", "secret", "token", "apikey", "api_key")

LEAST_CANDIDATE = 20
RUN = re.compile(rf"[A-Za-z0-9+/_-]{{{LEAST_CANDIDATE},}}={{0,2}}")
PARTS = [re.compile(rf"[A-Za-z0-9{more}]{{{LEAST_CANDIDATE},}}") for more in ("+/", "_-", "+")]
FALSE_DISCOVERIES = 0.01
LEAST_RANDOMNESS = 0.001

#: Alphabets from narrow to wide, each with the excess concentration of ordinary
#: writing in it: size times the sum of squared symbol shares, less one.
ALPHABETS = (
    ("decimal", "0123456789", 0.25),
    ("hex", "0123456789abcdef", 0.6),
    ("lower", "abcdefghijklmnopqrstuvwxyz", 0.7),
    ("upper", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", 0.7),
    ("base32", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", 1.1),
    ("lower36", "abcdefghijklmnopqrstuvwxyz0123456789", 1.3),
    ("base62", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789", 2.8),
    ("base64", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/", 2.9),
    ("base64url", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789-_", 2.9),
)
_PLACES = [(name, {c: i for i, c in enumerate(symbols)}, excess) for name, symbols, excess in ALPHABETS]


def normal_below(z: float) -> float:
    return 0.5 * math.erfc(-z / math.sqrt(2))


def chi_squared_below(x: float, df: float, excess: float = 0.0) -> float:
    """P(X <= x) for a chi-squared law with this non-centrality, by moment
    matching and the cube-root normal approximation."""
    if x <= 0:
        return 0.0
    scale = (df + 2 * excess) / (df + excess)
    df = (df + excess) ** 2 / (df + 2 * excess)
    spread = 2 / (9 * df)
    return normal_below(((x / scale / df) ** (1 / 3) - 1 + spread) / math.sqrt(spread))


def infer_encoding(run: str) -> tuple[str, list[int], int, float] | None:
    """The narrowest alphabet that holds the run (without padding), as
    (name, symbol numbers, alphabet size, excess of ordinary writing)."""
    body = set(run.rstrip("="))
    for name, places, excess in _PLACES:
        if body <= places.keys():
            return name, [places[c] for c in run.rstrip("=")], len(places), excess
    return None


def randomness_tests(numbers: list[int], size: int) -> tuple[float, float, float, float]:
    """The chi-squared statistic and the p values of the three tests under
    "every symbol is drawn alike and alone"."""
    n = len(numbers)
    counts = Counter(numbers)
    statistic = sum(c * c for c in counts.values()) * size / n - n
    uniform = 1 - chi_squared_below(statistic, size - 1)
    high = [2 * x >= size for x in numbers]
    above = sum(high)
    below = n - above
    runs = 1 + sum(a != b for a, b in zip(high, high[1:]))
    if above and below:
        mean = 1 + 2 * above * below / n
        variance = (mean - 1) * (mean - 2) / (n - 1)
        by_runs = 2 * normal_below(-abs(runs - mean) / math.sqrt(variance)) if variance > 0 else 1.0
    else:
        by_runs = 2.0 ** (1 - n)
    middle = sum(numbers) / n
    total = sum((x - middle) ** 2 for x in numbers)
    if total:
        serial = sum((a - middle) * (b - middle) for a, b in zip(numbers, numbers[1:])) / total
        by_serial = 2 * normal_below(-abs(serial + 1 / n) * math.sqrt(n))
    else:
        by_serial = 0.0
    return statistic, uniform, by_runs, by_serial


def combined(p_values: tuple[float, ...]) -> float:
    """Sum of log p values against its chi-squared law, in closed form."""
    half = -sum(math.log(max(p, 1e-300)) for p in p_values)
    term = total = 1.0
    for i in range(1, len(p_values)):
        term *= half / i
        total += term
    return math.exp(-half) * total


def ordinary_p(run: str) -> float:
    """How likely ordinary writing of this length looks so random; 1 where
    the tests speak against randomness."""
    found = infer_encoding(run)
    if found is None:
        return 1.0
    _, numbers, size, excess = found
    if len(numbers) < 8:
        return 1.0
    statistic, *p_values = randomness_tests(numbers, size)
    if combined(tuple(p_values)) < LEAST_RANDOMNESS:
        return 1.0
    return chi_squared_below(statistic, size - 1, excess * len(numbers))


def discoveries(p_values: list[float], rate: float = FALSE_DISCOVERIES) -> list[bool]:
    """Which hypotheses fall under the false-discovery rule."""
    order = sorted(range(len(p_values)), key=p_values.__getitem__)
    last = max((k for k, i in enumerate(order, 1) if p_values[i] <= rate * k / len(order)), default=0)
    chosen = set(order[:last])
    return [i in chosen for i in range(len(p_values))]


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind's place in KINDS, end) of the base rules, in order."""
    spans = []
    lowered = text.lower()
    if any(name in lowered for name in NAMES):
        spans += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= ASSIGN_LEAST]
    if "AKIA" in text:
        spans += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if len(m[0]) >= ACCESS_LEAST]
    spans += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(spans)


def candidates(text: str, base: list[tuple[int, int, int]]) -> list[tuple[int, int]]:
    """(start, end) of runs that no base spans cover, each followed by its parts."""
    found = []
    for run in RUN.finditer(text):
        at = run.start()
        for start, _, end in base:
            at = max(at, end) if start <= at else at
        if at >= run.end():
            continue
        whole = (run.start(), run.start() + len(run[0].rstrip("=")))
        parts = {p.span() for part in PARTS for p in part.finditer(text, *whole)} - {whole}
        found += [run.span(), *sorted(parts, key=lambda p: (p[0], -p[1]))]
    return found


def scan(text: str | None) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int]]]:
    """Base spans and all spans of a text, each sorted by start, then kind."""
    text = text or ""
    base = base_spans(text)
    spans = candidates(text, base)
    found, upto = [], -1
    for (start, end), kept in zip(spans, discoveries([ordinary_p(text[a:b]) for a, b in spans])):
        if kept and end > upto and not any(s <= start and end <= e for s, _, e in base):
            found.append((start, KINDS.index("random"), end))
            upto = end
    return base, sorted(base + found)


def joined(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[kind]}:{start}:{end}" for start, kind, end in spans)


def find_secrets(docs: DataFrame) -> DataFrame:
    """(doc_id, n_assign, n_access, n_hex, n_random, base_sha256, spans) per row."""

    def work(batch: dict[str, list]) -> dict[str, list]:
        found = [scan(text) for text in batch["text"]]
        number = lambda kind: [sum(k == kind for _, k, _ in every) for _, every in found]
        return {
            "doc_id": batch["doc_id"],
            **{f"n_{name}": number(kind) for kind, name in enumerate(KINDS)},
            "base_sha256": [hashlib.sha256(joined(base).encode()).hexdigest() for base, _ in found],
            "spans": [joined(every) for _, every in found],
        }

    return map_columns(
        docs.select(F.col("doc_id").cast("long"), "text"),
        "doc_id long, n_assign long, n_access long, n_hex long, n_random long, base_sha256 string, spans string",
        work,
    )


def masked(text: str | None, mark: str = "[SECRET]") -> str | None:
    """The text with every found span replaced; overlapping spans as one."""
    if not text:
        return text
    parts, at = [], 0
    for start, _, end in scan(text)[1]:
        if start >= at:
            parts += [text[at:start], mark]
        at = max(at, end)
    return "".join(parts) + text[at:] if parts else text


def mask_secrets(docs: DataFrame, mark: str = "[SECRET]") -> DataFrame:
    """The table with its secrets replaced in ``text``, ``n_chars`` following
    where the table has it. Texts without secrets stay as they are."""

    names = docs.columns
    at = f"c{names.index('text')}"
    # Places instead of names on the way: a name may hold a dot.
    own = docs.toDF(*(f"c{i}" for i in range(len(names))))

    def work(batch: dict[str, list]) -> dict[str, list]:
        return batch | {at: [masked(text, mark) for text in batch[at]]}

    out = map_columns(own, own.schema, work, ROWS_AT_ONCE).toDF(*names)
    return out.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out
