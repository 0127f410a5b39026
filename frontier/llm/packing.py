"""Packing of documents into sequences: best fit, longest pieces first.

A document's ids are cut into full windows first; what remains is one piece
shorter than a window. Full windows are sequences by themselves. Remaining pieces
are dealt over partitions and, within each, placed longest first into the open
window with the least capacity that still holds them: a segment tree over
capacities answers "the smallest capacity of at least this many with an open
window" in a few steps. Only lengths and checksums travel; texts never do.

Null texts count as empty: a document of the end id alone. Repeated rows are
packed as often as they stand. An empty table gives no rows.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from frontier.llm.common import arrow_rows, cut, lean
from frontier.llm.tokens import encoder, vocabulary_path

WINDOW = 1024
DOCS_A_PARTITION = 20_000
#: Texts that a worker encodes at once.
TEXTS_AT_ONCE = 500
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"


class CapacityTree:
    """Open windows by remaining capacity: leaves hold stacks, inner nodes
    whether any leaf below has a window."""

    def __init__(self, most: int):
        self.size = 1 << most.bit_length()
        self.open = [0] * (2 * self.size)
        self.stacks: list[list[int]] = [[] for _ in range(most + 1)]

    def add(self, capacity: int, window: int) -> None:
        self.stacks[capacity].append(window)
        node = self.size + capacity
        while node:
            self.open[node] += 1
            node >>= 1

    def take(self, least: int) -> tuple[int, int] | None:
        """A window of the smallest capacity >= least, taken out; or None."""
        node = self.size + least
        if not self.open[node]:
            while node > 1 and (node & 1 or not self.open[node + 1]):
                node >>= 1
            if node <= 1:
                return None
            node += 1
            while node < self.size:
                node = 2 * node if self.open[2 * node] else 2 * node + 1
        capacity = node - self.size
        while node:
            self.open[node] -= 1
            node >>= 1
        return capacity, self.stacks[capacity].pop()


def best_fit(lengths: list[int], window: int = WINDOW) -> tuple[list[int], list[int]]:
    """Window number and offset for every piece; pieces come longest first."""
    tree, opened = CapacityTree(window), 0
    windows, offsets = [], []
    for length in lengths:
        found = tree.take(length)
        if found is None:
            found = window, opened
            opened += 1
        capacity, number = found
        windows.append(number)
        offsets.append(window - capacity)
        if capacity > length:
            tree.add(capacity - length, number)
    return windows, offsets


def pieces(docs: DataFrame, vocabulary: str, window: int = WINDOW) -> DataFrame:
    """One row per piece of every document, without its ids."""
    schema = StructType.fromDDL(PIECES)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        arrow, encode = to_arrow_schema(schema), encoder(vocabulary)
        try:
            for batch in batches:
                if not batch.num_rows:
                    continue
                rows = []
                for doc_id, ids in zip(batch.column(0).to_pylist(), encode.encode_ended(batch.column(1))):
                    numbers = encode.numbers(ids).astype("<u4")
                    for start in range(0, len(numbers), window):
                        own = numbers[start : start + window]
                        rows.append((doc_id, start, len(own), zlib.crc32(own.tobytes()), len(numbers)))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), arrow.types)], schema=arrow)
        finally:
            encode.forget()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(lean(work), schema)


def pack(docs: DataFrame, vocabulary: str | None = None, window: int = WINDOW) -> DataFrame:
    """The pieces with sequence_id and offset. They are made here, of a few texts
    at a time, and written to the shared folder."""
    with arrow_rows(docs.sparkSession, TEXTS_AT_ONCE):
        own = cut(pieces(docs, vocabulary or vocabulary_path(), window))
    dealt = own.repartition(max(1, -(-docs.count() // DOCS_A_PARTITION))).withColumn("part", F.spark_partition_id())
    schema = StructType.fromDDL(f"{PIECES}, sequence_id long, offset long")

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(batches)) if (batches := [b for b in batches if b.num_rows]) else None
        if table is None:
            return
        doc, start, length = (table.column(i).to_numpy() for i in (0, 1, 2))
        order = np.lexsort((table.column(3).to_numpy(), start, doc, -length))
        windows, offsets = best_fit(length[order].tolist(), window)
        out = table.drop_columns(["part"]).take(pa.array(order))
        base = int(table.column("part")[0].as_py()) << 36
        out = out.append_column("sequence_id", pa.array(np.array(windows, np.int64) + base)).append_column("offset", pa.array(np.array(offsets, np.int64)))
        yield from out.cast(to_arrow_schema(schema)).to_batches(max_chunksize=20_000)

    return dealt.mapInArrow(lean(place), schema)
