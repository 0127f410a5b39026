"""Token ids by the tokenizers library, with a bounded memory of chunks.

The byte-level vocabulary splits a text at every single line end between
characters that aren't white space, and before every single blank between such.
So a text is the concatenation of its lines' blank-separated chunks, each encoded
with its leading blank, and each worker keeps the ids of chunks it has met: two
generations of up to ``MEMORY`` of them. Arrow splits many texts at a time and tells
their chunks apart; each different one is looked up once, and the texts' ids are
gathered from those of the chunks. New chunks go to the library many at a
time, joined by what separates them; the ids of the joined text are cut again
where a token begins with a blank, or is a line end. A word of letters with a
full stop or comma is the word's ids and the mark's. Texts with white space of
any other form go to the library whole, as do texts that hold one of the
vocabulary's added tokens: the library finds those before it splits.
"""

from __future__ import annotations

import os
from collections.abc import Callable

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

MEMORY = 300_000
#: Bytes of texts whose chunks are told apart together.
AT_ONCE = 4_000_000
JOINED = 1_000
END = 0


def vocabulary_path(name: str = "byte_bpe_50k.json") -> str:
    from frontier import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _words(chunks: set[str]) -> list[str]:
    """The chunks that hold something, and no white space."""
    own = list(chunks)
    return own if " ".join(own).split() == own else [c for c in own if c.split() == [c]]


class Generations:
    """Chunk to bytes of ids; the older half goes when the younger is full."""

    def __init__(self) -> None:
        self.young: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}

    def missing(self, chunks: set[str]) -> set[str]:
        """Of these chunks the unknown ones; the known ones are young now."""
        absent = chunks - self.young.keys()
        if len(self.young) + len(absent) > MEMORY and self.young:
            self.old, self.young = self.young, {}
            absent = chunks
        known = absent & self.old.keys()
        self.young.update((c, self.old[c]) for c in known)
        return absent - known


class Encoder:
    """Texts to little-endian ids of ``width`` bytes each."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.added = [t.content for t in self.library.get_added_tokens_decoder().values()]
        size = self.library.get_vocab_size()
        self.type = "<u2" if size <= 1 << 16 else "<u4"
        self.width = int(self.type[-1])
        self.blank_first = np.zeros(size, bool)
        for token, i in self.library.get_vocab().items():
            self.blank_first[i] = token.startswith("Ġ")
        self.line_end = self._library(["\n"])[0]
        self.marks = {mark: self._library([mark])[0].tobytes() for mark in ".,"}
        self.forget()

    def forget(self) -> None:
        """No chunk is known any more: workers live on, and so would their memory of chunks."""
        self.first, self.later = Generations(), Generations()

    def _library(self, texts: list[str]) -> list[np.ndarray]:
        found = self.library.encode_batch_fast(texts, add_special_tokens=False)
        return [np.array(e.ids, self.type) for e in found]

    def _learn_later(self, chunks: set[str]) -> None:
        new = _words(self.later.missing(chunks))
        marked = [c for c in new if c[-1] in ".," and c[:-1].isalpha()]
        stems = self.later.missing({c[:-1] for c in marked} - set(new))
        plain = [*(set(new) - set(marked)), *stems]
        groups = [plain[a : a + JOINED] for a in range(0, len(plain), JOINED)]
        known = self.later.young
        for group, ids in zip(groups, self._library(["".join(" " + c for c in g) for g in groups])):
            starts = np.flatnonzero(self.blank_first[ids])
            if len(starts) == len(group):
                data, bounds = ids.tobytes(), (self.width * np.append(starts, len(ids))).tolist()
                known.update(zip(group, (data[a:b] for a, b in zip(bounds, bounds[1:]))))
            else:
                known.update(zip(group, (x.tobytes() for x in self._library([" " + c for c in group]))))
        for c in marked:
            stem = known.get(c[:-1])
            known[c] = stem + self.marks[c[-1]] if stem is not None else self._library([" " + c])[0].tobytes()

    def _learn_first(self, chunks: set[str]) -> None:
        new = _words(self.first.missing(chunks))
        groups = [new[a : a + JOINED] for a in range(0, len(new), JOINED)]
        known = self.first.young
        for group, ids in zip(groups, self._library(["\n".join(g) for g in groups])):
            ends = np.flatnonzero(ids == self.line_end[0])
            if len(self.line_end) == 1 and len(ends) == len(group) - 1:
                data, bounds = ids.tobytes(), (self.width * np.concatenate([[-1], ends, [len(ids)]])).tolist()
                known.update(zip(group, (data[a + self.width : b] for a, b in zip(bounds, bounds[1:]))))
            else:
                known.update(zip(group, (x.tobytes() for x in self._library(group))))

    def _pool(self, chunks: pa.Array, memory: Generations, learn: Callable[[set[str]], None]) -> tuple[list[bytes], list[bool]]:
        """The ids of each of these different chunks, and which have none."""
        own = chunks.to_numpy(zero_copy_only=False).tolist()
        learn(set(own))
        found = list(map(memory.young.get, own))
        return [x or b"" for x in found], [x is None for x in found]

    def encode(self, texts: list[str | None] | pa.Array) -> list[bytes]:
        """The ids of each text; a null text is empty."""
        texts = pc.fill_null(pa.array(texts, pa.large_string()) if isinstance(texts, list) else texts.cast(pa.large_string()), "")
        if not len(texts):
            return []
        lines = pc.split_pattern(texts, "\n")
        chunks = pc.split_pattern(lines.flatten(), " ")
        line_of, chunk_of = lines.offsets.to_numpy(), chunks.offsets.to_numpy()
        line_of, chunk_of = line_of - line_of[0], chunk_of - chunk_of[0]
        flat = chunks.flatten()
        is_first = np.zeros(len(flat), bool)
        is_first[chunk_of[:-1]] = True
        later, first = (flat.filter(pa.array(which)).dictionary_encode() for which in (~is_first, is_first))
        of_later, none_later = self._pool(later.dictionary, self.later, self._learn_later)
        of_first, none_first = self._pool(first.dictionary, self.first, self._learn_first)
        # Three pools: chunks behind a blank, those that begin a text, those behind a line end.
        end = self.line_end.tobytes()
        pools = [*of_later, *of_first, *(end + x for x in of_first)]
        begins = first.indices.to_numpy() + len(of_later) + len(of_first)
        begins[line_of[:-1]] -= len(of_first)
        place = np.empty(len(flat), np.int64)
        place[~is_first], place[is_first] = later.indices.to_numpy(), begins
        sizes = np.fromiter(map(len, pools), np.int64, len(pools)) // self.width
        starts, size = (np.cumsum(sizes) - sizes)[place], sizes[place]
        upto = np.append(0, np.cumsum(size))
        data = self.numbers(b"".join(pools))[np.repeat(starts - upto[:-1], size) + np.arange(upto[-1])].tobytes()
        of_text = chunk_of[line_of]
        bounds = (self.width * upto[of_text]).tolist()
        out = [data[a:b] for a, b in zip(bounds, bounds[1:])]
        unknown = np.logical_or.reduceat(np.array([*none_later, *none_first, *none_first])[place], of_text[:-1])
        for token in self.added:
            unknown |= pc.match_substring(texts, token).to_numpy(zero_copy_only=False)
        whole = np.flatnonzero(unknown)
        for i, ids in zip(whole, self._library(texts.take(pa.array(whole)).to_pylist())):
            out[i] = ids.tobytes()
        return out

    def encode_ended(self, texts: list[str | None] | pa.Array, at_once: int = AT_ONCE) -> list[bytes]:
        """With the end id behind each text; so many bytes of texts at a time, or one text."""
        texts = pa.array(texts, pa.string()) if isinstance(texts, list) else texts
        upto = np.cumsum(pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False).astype(np.int64))
        end, out = np.array([END], self.type).tobytes(), []
        while len(out) < len(texts):
            a = len(out)
            b = max(a + 1, int(np.searchsorted(upto, (upto[a - 1] if a else 0) + at_once, side="right")))
            out += [ids + end for ids in self.encode(texts.slice(a, b - a))]
        return out

    def numbers(self, ids: bytes) -> np.ndarray:
        return np.frombuffer(ids, self.type)


_ENCODERS: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """One per worker process and vocabulary."""
    if path not in _ENCODERS:
        _ENCODERS[path] = Encoder(path)
    return _ENCODERS[path]
