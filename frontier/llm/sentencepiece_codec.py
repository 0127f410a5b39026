"""SentencePiece encoding by an Aho-Corasick automaton, and decoding.

All pieces of the vocabulary stand in one automaton. A unit of text is read once;
at each position the automaton's output links list the pieces that end there,
and each relaxes the best score of its end from that of its start. Where no
single piece covers a character, its UTF-8 bytes stand in as byte pieces. Pieces
are scored as a unigram law over their rank in the vocabulary: the share of rank
r is in proportion to 1 / (r + 1).

Blanks become the vocabulary's blank mark and a mark is put in front, as the
vocabulary's own library does. Only pieces of marks alone have a mark after
their first character, so marks followed by other characters form units whose
best paths are independent; each worker keeps the paths of up to ``MEMORY``
units. A mark that stands in the text itself is coded by its bytes, which makes
decoding exact for every text.

Null texts count as empty; an empty text has no ids. Equal scores go to the
longer last piece.
"""

from __future__ import annotations

import math
import re
import zlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from frontier.llm.common import map_columns
from frontier.llm.tokens import vocabulary_path

MARK = "▁"
MEMORY = 500_000
UNIT = re.compile(r" *[^ ]+| +")


class PieceCodec:
    def __init__(self, path: str):
        import ahocorasick
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        size = model.get_piece_size()
        self.pieces = [model.id_to_piece(i) for i in range(size)]
        total = sum(1 / (r + 1) for r in range(size))
        self.byte_ids = [0] * 256
        self.byte_of: dict[int, int] = {}
        self.automaton = ahocorasick.Automaton()
        self.scores = [0.0] * size
        self.single: set[str] = set()
        for i, piece in enumerate(self.pieces):
            self.scores[i] = -math.log((i + 1) * total)
            if model.is_byte(i):
                self.byte_ids[int(piece[3:5], 16)] = i
                self.byte_of[i] = int(piece[3:5], 16)
            elif not model.is_control(i) and not model.is_unknown(i):
                if MARK in piece[1:] and set(piece) != {MARK}:
                    raise ValueError("a piece with a blank mark inside breaks the units")
                own = piece.replace(MARK, " ")
                self.automaton.add_word(own, (len(own), i))
                if len(own) == 1:
                    self.single.add(own)
        self.automaton.make_automaton()
        self.known: dict[str, tuple[bytes, float]] = {}

    def best_path(self, unit: str) -> tuple[list[int], float]:
        """Ids and score of the unit's best segmentation (blanks stand for marks)."""
        n = len(unit)
        best = [-math.inf] * (n + 1)
        best[0] = 0.0
        back: list[tuple[int, int]] = [(0, -1)] * (n + 1)
        filled, scores = 0, self.scores

        def fill(upto: int) -> None:
            """Byte pieces for characters that no single piece covers."""
            nonlocal filled
            while filled < upto:
                if unit[filled] not in self.single:
                    score = best[filled] + sum(scores[self.byte_ids[b]] for b in unit[filled].encode())
                    if score > best[filled + 1]:
                        best[filled + 1], back[filled + 1] = score, (filled, -1)
                filled += 1

        for last, (length, piece) in self.automaton.iter(unit):
            end = last + 1
            if filled < end:
                fill(end)
            score = best[end - length] + scores[piece]
            if score > best[end]:
                best[end], back[end] = score, (end - length, piece)
            elif score == best[end] and end - length < back[end][0]:
                back[end] = (end - length, piece)
        fill(n)
        ids: list[int] = []
        at = n
        while at:
            start, piece = back[at]
            ids += [piece] if piece >= 0 else [self.byte_ids[b] for b in reversed(unit[start:at].encode())]
            at = start
        return ids[::-1], best[n]

    def units(self, text: str) -> list[str]:
        return UNIT.findall(" " + text) if text else []

    def encode(self, text: str | None) -> tuple[np.ndarray, float]:
        """Ids and total score of a text."""
        parts, total, known = [], 0.0, self.known
        for unit in self.units(text or ""):
            found = known.get(unit)
            if found is None:
                if len(known) >= MEMORY:
                    known.clear()
                ids, score = self.best_path(unit)
                found = known[unit] = (np.array(ids, "<u4").tobytes(), score)
            parts.append(found[0])
            total += found[1]
        return np.frombuffer(b"".join(parts), "<u4"), total

    def decode(self, ids: np.ndarray) -> str:
        """The text of ids that ``encode`` made; any ids give some text."""
        out = bytearray()
        for i in ids.tolist():
            byte = self.byte_of.get(i)
            out += self.text_bytes(i) if byte is None else bytes([byte])
        text = out.decode("utf-8", errors="replace")
        return text[1:] if text.startswith(" ") else text

    def text_bytes(self, i: int) -> bytes:
        if not hasattr(self, "_bytes"):
            self._bytes = [p.replace(MARK, " ").encode() for p in self.pieces]
        return self._bytes[i]


_CODECS: dict[str, PieceCodec] = {}


def codec(path: str) -> PieceCodec:
    if path not in _CODECS:
        _CODECS[path] = PieceCodec(path)
    return _CODECS[path]


def encode(docs: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """(doc_id, ids, score) per row."""
    path = vocabulary or vocabulary_path("piece_bpe_32k.model")

    def work(batch: dict[str, list]) -> dict[str, list]:
        found = [codec(path).encode(text) for text in batch["text"]]
        return {"doc_id": batch["doc_id"], "ids": [ids.astype(np.int32) for ids, _ in found], "score": [s for _, s in found]}

    return map_columns(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), "doc_id long, ids array<int>, score double", work)


def decode(encoded: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """(doc_id, text) per row of (doc_id, ids); null ids give an empty text."""
    path = vocabulary or vocabulary_path("piece_bpe_32k.model")

    def work(batch: dict[str, list]) -> dict[str, list]:
        return {"doc_id": batch["doc_id"], "text": [codec(path).decode(np.array(ids or [], np.int64)) for ids in batch["ids"]]}

    return map_columns(encoded.select("doc_id", "ids"), "doc_id long, text string", work)


def coded(docs: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """(doc_id, n_pieces, ids_crc32, score, exact): encoded, decoded and compared."""
    path = vocabulary or vocabulary_path("piece_bpe_32k.model")

    def work(batch: dict[str, list]) -> dict[str, list]:
        own = codec(path)
        out: dict[str, list] = {"doc_id": batch["doc_id"], "n_pieces": [], "ids_crc32": [], "score": [], "exact": []}
        for text in batch["text"]:
            ids, score = own.encode(text)
            out["n_pieces"].append(len(ids))
            out["ids_crc32"].append(zlib.crc32(ids.tobytes()))
            out["score"].append(score)
            out["exact"].append(own.decode(ids) == (text or ""))
        return out

    return map_columns(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), "doc_id long, n_pieces long, ids_crc32 long, score double, exact boolean", work)
