"""N-gram Jaccard join: a blocked sparse product of documents by n-grams.

Rows of the incidence matrix are classes of equal shingle sets, columns are
shingles. Two classes link when 100 * overlap >= 75 * union. The product is
never made in full:

* Columns stand in one global order, frequent ones last. Which are frequent is
  counted over all documents; the set of them is a bit table of at most
  ``TABLE_BITS`` bits, whose threshold rises until it fits. A row keeps its
  leading columns, of which any row that it links with shares at least one (a
  prefix derived from its size), each with the room that is left from there on.
* Entries are packed per block of columns and multiplied block by block. A short
  column gives its pairs, and equal pairs of a block add up; the counts of all
  blocks add up to a pair's overlap over the short columns of both prefixes. To
  that comes at most what lies behind the last shared column, and what long
  columns may hold: a pair whose sum stays below the least overlap that the sizes
  ask for is discarded, as is one whose first shared column leaves too little.
* In a long column each row is paired with a pivot, the row with most room, that
  is with fewest columns of its own. Only the largest columns are dealt over
  several tasks, whose pivots meet once more; as no task knows the smallest set
  of such a column, all its members stay until the least size is known.
* The pairs that are left are counted exactly on whole sets, and linked rows are
  merged into components. Only then do long columns give their remaining pairs,
  those of rows in different components: bit signatures of whole sets bound each
  one's overlap in place, in blocks of bounded size, and only pairs that pass are
  made. So no link between different components is lost, and no column's
  pairs are all made.

The order and the dealing of columns never change results, only the work.

Null texts count as empty; empty sets link with nothing and form components of
their own. Null ids are carried: a component's id is its smallest id, null if
it has none. Repeated rows are equal sets and fall into one class. Columns other
than doc_id and text may have any name.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from frontier.llm.common import Cuts, arrow_rows, fresh_name, lean
from frontier.operators.components import star_components
from frontier.operators.joins import spread_join

WORDS = 5
THRESHOLD = 75
#: Columns of more rows are frequent, and long.
SHORT_COLUMN = 16
#: Share of a set, by hash order, whose columns are counted.
COUNTED = 0.5
TABLE_BITS = 1 << 28
BITS_A_KEY = 16
#: Columns of more rows are dealt over tasks; at most so many columns.
DEAL_ROWS = 65_536
HOT_MOST = 100_000
BLOCK = 2048
FLUSH_ENTRIES = 500_000
BROADCAST_ROWS = 2_000_000
SLICE_BYTES = 1_000_000
#: Rows of texts, or of pairs with their sets, that a task holds at once.
AT_ONCE = 1000
MOST_PLACES = 1 << 14
LANES = 8

_MULTIPLIERS = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F)]
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_SPACE = np.isin(np.arange(256), [32, 9, 10, 11, 12, 13])
_MASKS = np.array([(1 << 8 * i) - 1 for i in range(8)] + [(1 << 64) - 1], np.uint64)


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x7FB5D329728EA185)
    return x ^ (x >> np.uint64(29))


def _word_hashes(data: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """A hash per word of ``data``, eight bytes at a time; words of more than
    ``LANES`` such lanes one by one. ``data`` ends in eight spare bytes."""
    from xxhash import xxh64_intdigest

    windows = np.ndarray(len(data) - 7, "<u8", data.data, strides=(1,))
    out = _mixed((windows[starts] & _MASKS[np.minimum(lengths, 8)]) + lengths.astype(np.uint64) * _MULTIPLIERS[0])
    for lane in range(1, LANES):
        longer = np.flatnonzero((lengths > 8 * lane) & (lengths <= 8 * LANES))
        if not len(longer):
            break
        part = windows[starts[longer] + 8 * lane] & _MASKS[np.minimum(lengths[longer] - 8 * lane, 8)]
        out[longer] = _mixed((out[longer] ^ part) * _MULTIPLIERS[1] + np.uint64(lane))
    for i in np.flatnonzero(lengths > 8 * LANES):
        out[i] = xxh64_intdigest(data[starts[i] : starts[i] + lengths[i]].tobytes())
    return out


def _slice_sets(texts: pa.Array, words: int) -> list[np.ndarray]:
    offsets = np.frombuffer(texts.buffers()[1], np.int32 if pa.types.is_string(texts.type) else np.int64)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    raw = np.frombuffer(texts.buffers()[2], np.uint8) if offsets[-1] > offsets[0] else np.zeros(0, np.uint8)
    raw = raw[offsets[0] : offsets[-1]]
    offsets = offsets - offsets[0]
    data = np.zeros(len(raw) + 8, np.uint8)
    np.take(_LOWER, raw, out=data[: len(raw)])
    inside = np.concatenate([~_SPACE[raw], [False]])
    cut = np.zeros(len(raw) + 1, bool)
    cut[offsets] = True
    before = np.concatenate([[False], inside[:-1]])
    starts = np.flatnonzero(inside & (~before | cut))
    ends = np.flatnonzero(before & (~inside | cut))
    ids = _word_hashes(data, starts, ends - starts)
    bounds = np.searchsorted(starts, offsets)
    whole = len(ids) - words + 1
    total = np.zeros(max(0, whole), np.uint64)
    for i in range(words if whole > 0 else 0):
        total += ids[i : i + whole] * (_MULTIPLIERS[i % len(_MULTIPLIERS)] * np.uint64(2 * (i // len(_MULTIPLIERS)) + 1))
    total = _mixed(total)
    out = []
    for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist()):
        if b - a >= words:
            own = np.sort(total[a : b - words + 1])
            out.append(own[np.concatenate([[True], own[1:] != own[:-1]])])
        elif b > a:
            short = ids[a:b] * (np.arange(b - a, dtype=np.uint64) * np.uint64(2) + _MULTIPLIERS[0])
            out.append(_mixed(short.sum(keepdims=True) + np.uint64(b - a)))
        else:
            out.append(total[:0])
    return out


def shingle_sets(texts: pa.Array, words: int = WORDS) -> Iterator[np.ndarray]:
    """Sorted distinct hashes of each text's shingles, empty without words; a
    few texts at a time, so that memory is bounded by ``SLICE_BYTES`` or a text."""
    texts = pc.fill_null(texts, "")
    sizes = np.cumsum(pc.binary_length(texts).to_numpy(zero_copy_only=False).astype(np.int64))
    at = 0
    while at < len(texts):
        done = sizes[at - 1] if at else 0
        upto = max(at + 1, int(np.searchsorted(sizes, done + SLICE_BYTES)))
        yield from _slice_sets(texts.slice(at, upto - at), words)
        at = upto


def shingles(text: str | None, words: int = WORDS) -> np.ndarray:
    """The set of one text."""
    return next(shingle_sets(pa.array([text], pa.string()), words))


def digest(hashes: np.ndarray) -> int:
    """A signed 64-bit number of the whole set."""
    from xxhash import xxh64_intdigest

    return xxh64_intdigest(hashes.tobytes()) - (1 << 63)


def least_overlap(a, b):
    """The overlap from which sets of these sizes link."""
    return -(-THRESHOLD * (a + b) // (100 + THRESHOLD))


def prefix_length(n: int) -> int:
    return n - -(-THRESHOLD * n // 100) + 1


def may_link(left_a, size_a, left_b, size_b):
    """Whether overlaps of at most ``left`` can reach what the sizes ask for."""
    return np.minimum(left_a, left_b) * (100 + THRESHOLD) >= THRESHOLD * (size_a + size_b)


def _partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def _block_bits(spark: SparkSession) -> int:
    """Column blocks are a power of two, several for each partition."""
    return min(16, max(8, (4 * _partitions(spark) - 1).bit_length()))


def _row_key() -> Column:
    return F.xxhash64("doc_id", "text")


def _keys(hashes: np.ndarray, bits: int) -> np.ndarray:
    """What names a column among frequent ones: 40 high and ``bits`` more bits;
    those are the block's."""
    return hashes >> np.uint64(24 - bits)


def _blocks(hashes: np.ndarray, bits: int) -> np.ndarray:
    return (_keys(hashes, bits) & np.uint64((1 << bits) - 1)).astype(np.int64)


def _split_by(block: np.ndarray, values: np.ndarray) -> tuple[list[int], list[bytes]]:
    order = np.argsort(block, kind="stable")
    block, values = block[order], values[order]
    bounds = np.flatnonzero(np.diff(block)) + 1
    return block[np.concatenate([[0], bounds])].tolist(), [p.tobytes() for p in np.split(values, bounds)]


def frequent_columns(docs: DataFrame, bits: int) -> DataFrame:
    """(key, n): columns of more than ``SHORT_COLUMN`` texts, counted over all
    documents. Texts that repeat within a task count once."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, held, seen = [], 0, set()

        def flush() -> pa.RecordBatch:
            nonlocal held
            own = np.concatenate(parts)
            parts.clear()
            held = 0
            high = (own >> np.uint64(24)).astype("<u8").view(np.uint8).reshape(-1, 8)[:, :5]
            ids, pieces = _split_by(_blocks(own, bits), high)
            return pa.RecordBatch.from_arrays([pa.array(ids, pa.int32()), pa.array(pieces, pa.binary())], names=["block", "highs"])

        for batch in batches:
            for own in shingle_sets(batch.column(0)):
                own = own[: int(len(own) * COUNTED) + 1]
                if not len(own) or (name := digest(own)) in seen:
                    continue
                if len(seen) > 1_000_000:
                    seen.clear()
                seen.add(name)
                parts.append(own)
                held += len(own)
                if held >= FLUSH_ENTRIES:
                    yield flush()
        if held:
            yield flush()

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = []
        for batch in batches:
            for block, piece in zip(batch.column(0).to_numpy(), batch.column(1)):
                raw = np.frombuffer(piece.as_buffer(), np.uint8).reshape(-1, 5)
                wide = np.zeros((len(raw), 8), np.uint8)
                wide[:, :5] = raw
                parts.append((wide.view("<u8").ravel() << np.uint64(bits)) | np.uint64(block))
        if parts:
            own = np.sort(np.concatenate(parts))
            parts.clear()
            starts = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]]))
            sizes = np.diff(np.append(starts, len(own)))
            many = sizes > SHORT_COLUMN
            yield pa.RecordBatch.from_arrays([pa.array(own[starts[many]].astype(np.int64)), pa.array(sizes[many].astype(np.int64))], names=["key", "n"])

    packed = docs.select("text").mapInArrow(lean(pack), "block int, highs binary")
    return packed.repartition(_partitions(docs.sparkSession), "block").mapInArrow(lean(count), "key long, n long")


class Order:
    """The global order of columns: frequent ones last, by hash among equals."""

    def __init__(self, table: np.ndarray, size: int, bits: int, dealt: np.ndarray, deals: np.ndarray):
        self.table, self.size, self.bits, self.dealt, self.deals = table, size, bits, dealt, deals

    def late(self, hashes: np.ndarray) -> np.ndarray:
        place = (_mixed(_keys(hashes, self.bits)) & np.uint64(self.size - 1)).astype(np.int64)
        return (self.table[place >> 3] >> (place & 7).astype(np.uint8) & 1).astype(bool)

    def leading(self, own: np.ndarray, k: int) -> np.ndarray:
        late = self.late(own)
        first = own[~late][:k]
        return first if len(first) == k else np.concatenate([first, own[late][: k - len(first)]])

    def deals_of(self, hashes: np.ndarray) -> np.ndarray:
        """Over how many tasks a column is dealt; 1 for all but the largest."""
        if not len(self.dealt):
            return np.ones(len(hashes), np.int64)
        key = _keys(hashes, self.bits).astype(np.int64)
        at = np.minimum(np.searchsorted(self.dealt, key), len(self.dealt) - 1)
        return np.where(self.dealt[at] == key, self.deals[at], 1)


def _order(frequent: DataFrame, bits: int) -> Order:
    """The bit table holds the most frequent columns that go into it."""
    classes = {r[0]: r[1] for r in frequent.groupBy(F.floor(F.log2("n")).cast("int").alias("c")).count().collect()}
    least, held = 64, 0
    for c in sorted(classes, reverse=True):
        if held + classes[c] > TABLE_BITS // BITS_A_KEY:
            break
        least, held = c, held + classes[c]
    size = max(1 << 15, 1 << (BITS_A_KEY * held).bit_length())
    keys = frequent.where(F.col("n") >= F.lit(2.0) ** F.lit(least)).select("key")

    def bit_places(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            place = _mixed(batch.column(0).to_numpy().view(np.uint64)) & np.uint64(size - 1)
            yield pa.RecordBatch.from_arrays([pa.array((place >> np.uint64(15)).astype(np.int64)), pa.array((place & np.uint64(32767)).astype(np.int64))], names=["page", "bit"])

    pages = keys.mapInArrow(lean(bit_places), "page long, bit long").groupBy("page").agg(F.bitmap_construct_agg("bit").alias("bits"))
    table = np.zeros(size // 8, np.uint8)
    for page in pages.collect():
        table[page["page"] * 4096 : page["page"] * 4096 + 4096] = np.frombuffer(bytes(page["bits"]), np.uint8)
    top = frequent.where(F.col("n") > DEAL_ROWS).orderBy(F.desc("n"), "key").limit(HOT_MOST).toPandas().sort_values("key")
    deals = np.minimum(-(-top["n"].to_numpy() // DEAL_ROWS), 1 << bits)
    return Order(table, size, bits, top["key"].to_numpy(), deals)


# Rows of the packed stage: entries of a column block, or facts about a document.
PACKED = "block int, entries binary, row long, doc_id long, n int, digest long"
#: kind 0 documents (a digest, b doc_id, h row key); 1 products of short columns (a, b,
#: n_a, n_b, count, top, low); 2 members of long columns (h, a, n_a, top); 3 pivots of
#: dealt columns; 4 members of dealt columns; 5 how many entries in long columns a has.
FACTS = "kind int, h long, a long, b long, n_a int, n_b int, count int, top int, low int"
_NAMES = [x.split()[0] for x in FACTS.split(", ")]
_FACTS_ARROW = pa.schema([(name, pa.int64() if name in "hab" else pa.int32()) for name in _NAMES])
_ENTRY = np.dtype([("h", "<u8"), ("a", "<i8"), ("n", "<u4"), ("room", "<u4")])


def _pack(docs: DataFrame, order) -> DataFrame:
    """``order``: a broadcast Order."""
    schema = StructType.fromDDL(PACKED)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        arrow = to_arrow_schema(schema)
        columns: Order = order.value
        blocks = 1 << columns.bits
        parts: list[np.ndarray] = []
        held, seen = 0, set()

        def facts(values: list) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(values, arrow.types)], schema=arrow)

        def flush() -> Iterator[pa.RecordBatch]:
            nonlocal held
            if parts:
                entries = np.concatenate(parts)
                block = _blocks(entries["h"], columns.bits)
                deals = columns.deals_of(entries["h"])
                block = (block + entries["a"] % deals * 37) % blocks
                ids, pieces = _split_by(block, entries)
                for a in range(0, len(ids), 256):
                    some = ids[a : a + 256]
                    empty = [None] * len(some)
                    yield facts([some, pieces[a : a + 256], empty, empty, empty, empty])
            parts.clear()
            held = 0

        for batch in batches:
            if not batch.num_rows:
                continue
            rows, ids = (batch.column(i).to_pylist() for i in (0, 1))
            sizes, digests = [], []
            for own in shingle_sets(batch.column(2)):
                n = len(own)
                sizes.append(n)
                digests.append(digest(own) if n else None)
                if not n or digests[-1] in seen:
                    continue
                seen.add(digests[-1])
                k = prefix_length(n)
                entry = np.empty(k, _ENTRY)
                entry["h"], entry["a"], entry["n"], entry["room"] = columns.leading(own, k), digests[-1], n, n - np.arange(k)
                parts.append(entry)
                held += k
                if held >= FLUSH_ENTRIES:
                    yield from flush()
            if len(seen) > 1_000_000:
                seen.clear()
            yield facts([[r % blocks for r in rows], [None] * len(rows), rows, ids, sizes, digests])
        yield from flush()

    return docs.select(_row_key().alias("row"), "doc_id", "text").mapInArrow(lean(work), schema)


def column_pairs(h: np.ndarray, a: np.ndarray, n: np.ndarray, room: np.ndarray, dealt: np.ndarray) -> tuple[np.ndarray, ...]:
    """Multiply columns; all results are places in the given arrays, equal rows of
    a column must have been merged: (all pairs of short columns, pairs of long
    ones with their pivots, entries of long columns, members among those, pivots
    of dealt columns). Dealt columns count as long: of them every row is a member,
    as the partners of a row may all be elsewhere."""
    order = np.lexsort((a, -room.astype(np.int64), h))
    hs = h[order]
    starts = np.flatnonzero(np.concatenate([[True], hs[1:] != hs[:-1]])) if len(hs) else np.zeros(0, np.int64)
    sizes = np.diff(np.append(starts, len(hs)))
    none = np.zeros(0, np.int64)
    first, second, long, members, pivots, with_pivots = [none], [none], [none], [none], [none], [np.zeros((0, 2), np.int64)]
    of_dealt = dealt[order[starts]] if len(starts) else np.zeros(0, bool)
    for size in range(2, SHORT_COLUMN + 1):
        at = starts[(sizes == size) & ~of_dealt]
        i, j = np.triu_indices(size, 1)
        first.append(order[(at[:, None] + i).ravel()])
        second.append(order[(at[:, None] + j).ravel()])
    shared = np.stack([np.concatenate(first), np.concatenate(second)], 1)
    for s, size, is_dealt in zip(starts, sizes, of_dealt):
        if size <= SHORT_COLUMN and not is_dealt:
            continue
        whole = order[s : s + size]
        long.append(whole)
        own = whole[may_link(room[whole], n[whole], room[whole], n[whole].min())]
        left = own
        while len(left):
            pivot, rest = left[0], left[1:]
            if is_dealt:
                pivots.append(pivot[None])
            partners = own[may_link(room[pivot], n[pivot], room[own], n[own]) & (own != pivot)]
            with_pivots.append(np.stack([np.full(len(partners), pivot), partners], 1))
            left = rest[~may_link(room[pivot], n[pivot], room[rest], n[rest])]
        members.append(whole if is_dealt else own)
    return shared, np.concatenate(with_pivots), np.concatenate(long), np.concatenate(members), np.concatenate(pivots)


def accumulated(i: np.ndarray, j: np.ndarray, counts: bool, a: np.ndarray, n: np.ndarray, room: np.ndarray) -> dict[str, np.ndarray]:
    """One row per pair of different rows: how many columns they share here, and
    the most and the least room that such a column leaves."""
    swap = a[i] > a[j]
    i, j = np.where(swap, j, i), np.where(swap, i, j)
    other = a[i] != a[j]
    i, j = i[other], j[other]
    least = np.minimum(room[i], room[j])
    order = np.lexsort((least, a[j], a[i]))
    i, j, least = i[order], j[order], least[order]
    new = np.concatenate([[True], (a[i][1:] != a[i][:-1]) | (a[j][1:] != a[j][:-1])]) if len(i) else np.zeros(0, bool)
    starts = np.flatnonzero(new)
    sizes = np.diff(np.append(starts, len(i)))
    ends = starts + sizes - 1
    found = {"a": a[i][starts], "b": a[j][starts], "n_a": n[i][starts], "n_b": n[j][starts], "top": least[ends]}
    return found | ({"count": sizes, "low": least[starts]} if counts else {"count": np.zeros(len(starts), np.int64)})


def _fact_batches(kind: int, at_once: int = 20_000, **columns: np.ndarray) -> Iterator[pa.RecordBatch]:
    size = len(columns["a"])
    for s in range(0, size, at_once):
        some = {"kind": np.full(min(at_once, size - s), kind, np.int32)} | {k: c[s : s + at_once] for k, c in columns.items()}
        arrays = [pa.array(np.ascontiguousarray(some[f.name]).astype(f.type.to_pandas_dtype()), f.type) if f.name in some else pa.nulls(len(some["kind"]), f.type) for f in _FACTS_ARROW]
        yield pa.RecordBatch.from_arrays(arrays, schema=_FACTS_ARROW)


def _multiply(packed: DataFrame, order) -> DataFrame:
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = []
        for batch in batches:
            about = batch.column(2).is_valid()
            parts += [np.frombuffer(x.as_buffer(), _ENTRY) for x in batch.column(1).filter(pc.invert(about))]
            facts = batch.filter(about)
            if facts.num_rows:
                have = {"kind": pa.array(np.zeros(facts.num_rows, np.int32)), "h": facts.column(2), "a": facts.column(5), "b": facts.column(3), "n_a": facts.column(4)}
                yield pa.RecordBatch.from_arrays([have.get(f.name, pa.nulls(facts.num_rows, f.type)) for f in _FACTS_ARROW], schema=_FACTS_ARROW)
        if not parts:
            return
        e = np.concatenate(parts)
        parts.clear()
        e = e[np.lexsort((e["a"], e["h"]))]
        e = e[np.concatenate([[True], (e["h"][1:] != e["h"][:-1]) | (e["a"][1:] != e["a"][:-1])])]
        dealt = order.value.deals_of(e["h"]) > 1
        again = e["h"][1:] == e["h"][:-1]
        shared = dealt | np.concatenate([[False], again]) | np.concatenate([again, [False]])
        e, dealt = e[shared], dealt[shared]
        h, a = e["h"].copy(), e["a"].copy()
        n, room = e["n"].astype(np.int64), e["room"].astype(np.int64)
        pairs, with_pivots, long, members, pivots = column_pairs(h, a, n, room, dealt)
        yield from _fact_batches(1, **accumulated(pairs[:, 0], pairs[:, 1], True, a, n, room))
        yield from _fact_batches(1, **accumulated(with_pivots[:, 0], with_pivots[:, 1], False, a, n, room))
        for kind, own in ((2, members[~dealt[members]]), (3, pivots), (4, members[dealt[members]])):
            yield from _fact_batches(kind, h=h[own].view(np.int64), a=a[own], n_a=n[own], top=room[own])
        rows, counts = np.unique(a[long], return_counts=True)
        yield from _fact_batches(5, a=rows, count=counts)

    return packed.repartition(_partitions(packed.sparkSession), "block").select(*(x.split()[0] for x in PACKED.split(", "))).mapInArrow(lean(work), FACTS)


def _pivot_pairs(pivots: DataFrame) -> DataFrame:
    """Pivots of dealt columns meet, as a column of their own: rows of kind 1."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = [b for b in batches if b.num_rows]
        if not rows:
            return
        h, a, n, room = (np.concatenate([b.column(i).to_numpy() for b in rows]) for i in range(4))
        n, room = n.astype(np.int64), room.astype(np.int64)
        pairs, with_pivots, *_ = column_pairs(h, a, n, room, np.zeros(len(h), bool))
        both = np.concatenate([pairs[may_link(room[pairs[:, 0]], n[pairs[:, 0]], room[pairs[:, 1]], n[pairs[:, 1]])], with_pivots])
        yield from _fact_batches(1, **accumulated(both[:, 0], both[:, 1], False, a, n, room))

    own = pivots.select("h", "a", "n_a", "top").distinct()
    return own.repartition(_partitions(pivots.sparkSession), "h").mapInArrow(lean(work), FACTS)


def _asked() -> Column:
    """The least overlap times (100 + THRESHOLD) that the sizes ask for."""
    return (F.col("n_a").cast("long") + F.col("n_b")) * THRESHOLD


def _rest(n: str) -> Column:
    return F.floor(F.col(n).cast("long") * THRESHOLD / 100)


def _within_bounds(pairs: DataFrame, long: DataFrame) -> DataFrame:
    """The pairs (a, b, n_a, n_b, count, low) whose overlap can still suffice:
    what was counted, what long columns may hold, and what lies behind the last
    shared short column (without one, behind the prefixes)."""
    of = lambda name: long.select(F.col("a").alias(name), F.col("long").alias(f"long_{name}"))
    both = pairs.join(of("a"), "a", "left").join(of("b"), "b", "left")
    in_long = F.least(F.coalesce("long_a", F.lit(0)), F.coalesce("long_b", F.lit(0)))
    behind = F.coalesce(F.col("low") - 1, F.greatest(_rest("n_a"), _rest("n_b")))
    return both.where((F.col("count") + in_long + behind) * (100 + THRESHOLD) >= _asked()).select("a", "b")


def _members(facts: DataFrame) -> DataFrame:
    """(h, a, n, room): members of long columns. Those of dealt columns, at most
    ``HOT_MOST``, stay where they reach the smallest set of the whole column."""
    whole, dealt = (facts.where(F.col("kind") == kind).select("h", "a", F.col("n_a").alias("n"), F.col("top").alias("room")).distinct() for kind in (2, 4))
    least = dealt.groupBy("h").agg(F.min("n").alias("least"))
    reaching = F.col("room").cast("long") * (100 + THRESHOLD) >= (F.col("n").cast("long") + F.col("least")) * THRESHOLD
    return whole.union(dealt.join(F.broadcast(least), "h").where(reaching).select("h", "a", "n", "room"))


def signature(hashes: np.ndarray) -> np.ndarray:
    """Which places of a bit table the set's hashes fall on, as 64-bit words; eight
    places a hash within bounds."""
    size = min(MOST_PLACES, max(64, 1 << (8 * len(hashes) - 1).bit_length()))
    places = np.zeros(size, np.uint8)
    places[(hashes >> np.uint64(16)).astype(np.int64) & (size - 1)] = 1
    return np.packbits(places, bitorder="little").view("<u8")


def most_overlap(x: np.ndarray, y: np.ndarray, size_x: np.ndarray, size_y: np.ndarray) -> np.ndarray:
    """Bounds of overlaps from rows of signatures: a place that only one set has
    is a hash that the other one lacks. The wider signatures are folded."""
    width = min(x.shape[1], y.shape[1])
    x, y = (np.bitwise_or.reduce(v.reshape(len(v), -1, width), axis=1) for v in (x, y))
    lacks_y, lacks_x = (np.bitwise_count(v).sum(1, dtype=np.int64) for v in (x & ~y, y & ~x))
    return np.minimum(size_x - lacks_y, size_y - lacks_x)


def _signatures(docs: DataFrame, rows: DataFrame, cut: Cuts) -> DataFrame:
    """(a, places): signatures of the documents with these row keys."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own = [(digest(x), signature(x).tobytes()) for x in shingle_sets(batch.column(0))]
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in own], pa.int64()), pa.array([x[1] for x in own], pa.binary())], names=["a", "places"])

    return cut(_texts_of(docs, rows).mapInArrow(lean(work), "a long, places binary").dropDuplicates(["a"]))


def _cross_pairs(docs: DataFrame, members: DataFrame, labels: DataFrame, classes: DataFrame, cut: Cuts) -> DataFrame:
    """Pairs of long columns whose rows are in different components, as far as
    room and signatures allow a link. A column's largest component meets all other
    rows, and those meet each other, in blocks; nothing else is compared."""
    rows = members.join(labels.select(F.col("v").alias("a"), "component"), "a", "left").withColumn("component", F.coalesce("component", "a"))
    rows = cut(rows.select("h", "a", "component", "n", "room"))
    counts = rows.groupBy("h", "component").agg(F.count("*").alias("n"))
    spread = counts.groupBy("h").agg(F.max(F.struct("n", "component")).alias("major"), F.sum("n").alias("size")).where("size > major.n")
    blocks = lambda n: F.ceil(n / BLOCK).cast("int")
    spread = spread.select("h", F.col("major.component").alias("major"), blocks(F.col("size") - F.col("major.n")).alias("others"), blocks(F.col("major.n")).alias("majors"))
    active = cut(spread_join(rows, spread, "h"))
    keys = cut(active.select(F.col("a").alias("digest")).distinct().join(classes, "digest").select(F.col("best.row").alias("row")))
    known = spread_join(active, _signatures(docs, keys, cut), "a")
    is_major = F.col("component") == F.col("major")
    own = F.when(is_major, F.col("others") + F.pmod(F.xxhash64("a"), F.col("majors"))).otherwise(F.pmod(F.xxhash64("a"), F.col("others"))).cast("int")
    every = F.sequence(F.lit(0), F.when(is_major, F.col("others")).otherwise(F.col("others") + F.col("majors")) - 1)
    dealt = known.withColumn("own", own).withColumn("other", F.explode(every))
    dealt = dealt.select("h", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "a", "component", "n", "room", "places")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = [b for b in batches if b.num_rows]
        if not got:
            return
        h, i, j, side, a, component, n, room = (np.concatenate([b.column(k).to_numpy() for b in got]) for k in range(8))
        places = [x for b in got for x in b.column(8)]
        width = np.array([len(x.as_buffer()) // 8 for x in places])
        n, room = n.astype(np.int64), room.astype(np.int64)
        order = np.lexsort((j, i, h))
        change = (np.diff(h[order]) != 0) | (np.diff(i[order]) != 0) | (np.diff(j[order]) != 0)
        left_of, right_of, held = [], [], 0

        def bounded(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            keep = np.zeros(len(x), bool)
            for shape in {*zip(width[x].tolist(), width[y].tolist())}:
                at = np.flatnonzero((width[x] == shape[0]) & (width[y] == shape[1]))
                for some in np.array_split(at, 1 + len(at) * max(shape) // 2_000_000):
                    tables = []
                    for rows_of, wide in zip((x[some], y[some]), shape):
                        unique, back = np.unique(rows_of, return_inverse=True)
                        tables.append(np.frombuffer(b"".join(places[r].as_py() for r in unique), "<u8").reshape(-1, wide)[back])
                    most = most_overlap(*tables, n[x[some]], n[y[some]])
                    keep[some] = most * (100 + THRESHOLD) >= THRESHOLD * (n[x[some]] + n[y[some]])
            return x[keep], y[keep]

        def flush() -> pa.RecordBatch:
            found = accumulated(np.concatenate(left_of), np.concatenate(right_of), False, a, n, room)
            return pa.RecordBatch.from_arrays([pa.array(found["a"]), pa.array(found["b"]), pa.array(found["n_a"].astype(np.int32)), pa.array(found["n_b"].astype(np.int32))], names=["a", "b", "n_a", "n_b"])

        for group in np.split(order, np.flatnonzero(change) + 1):
            left = group[side[group] == i[group]]
            right = left if i[group[0]] == j[group[0]] else group[side[group] == j[group]]
            fits = may_link(room[left][:, None], n[left][:, None], room[right][None], n[right][None]) & (component[left][:, None] != component[right][None])
            if i[group[0]] == j[group[0]]:
                fits = np.triu(fits, 1)
            x, y = np.nonzero(fits)
            x, y = bounded(left[x], right[y])
            left_of.append(x)
            right_of.append(y)
            held += len(x)
            if held > 1_000_000:
                yield flush()
                left_of, right_of, held = [], [], 0
        if held:
            yield flush()

    made = dealt.repartition(_partitions(members.sparkSession), "h", "i", "j").mapInArrow(lean(work), "a long, b long, n_a int, n_b int")
    return made.distinct()


def _texts_of(docs: DataFrame, rows: DataFrame) -> DataFrame:
    """(text) of the documents with these row keys. Beyond ``BROADCAST_ROWS`` of
    them the texts are joined by key."""
    few = rows.count() <= BROADCAST_ROWS
    keyed = docs.select(_row_key().alias("row"), "text")
    return keyed.join(F.broadcast(rows) if few else rows, "row", "left_semi").select("text")


def _sets_of(docs: DataFrame, rows: DataFrame, cut: Cuts) -> DataFrame:
    """(digest, hashes): the sets of the documents with these row keys."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 500):
                own = list(shingle_sets(batch.column(0).slice(at, 500)))
                yield pa.RecordBatch.from_arrays([pa.array([digest(x) for x in own], pa.int64()), pa.array([x.tobytes() for x in own], pa.binary())], names=["digest", "hashes"])

    return cut(_texts_of(docs, rows).mapInArrow(lean(work), "digest long, hashes binary").dropDuplicates(["digest"]))


def overlap(x: np.ndarray, y: np.ndarray) -> int:
    """How many hashes two sorted sets of distinct hashes share."""
    if len(x) > len(y):
        x, y = y, x
    at = np.searchsorted(y, x)
    at[at == len(y)] = len(y) - 1
    return int((y[at] == x).sum())


def _links(pairs: DataFrame, sets: DataFrame, cut: Cuts) -> DataFrame:
    """(a, b) of the pairs whose exact overlap suffices. The ends in many pairs,
    pivots, come first, while rows are small."""
    ends = pairs.select(F.col("a").alias("end")).union(pairs.select("b")).groupBy("end").agg(F.count("*").alias("n"))
    busy = ends.where(F.col("n") > 1000).select("end")
    turned = pairs.join(busy.select(F.col("end").alias("b"), F.lit(True).alias("turn")), "b", "left")
    turned = turned.select(F.when(F.col("turn"), F.col("b")).otherwise(F.col("a")).alias("x"), F.when(F.col("turn"), F.col("a")).otherwise(F.col("b")).alias("y"))
    turned = cut(turned)
    left = sets.select(F.col("digest").alias("x"), F.col("hashes").alias("of_x"))
    right = sets.select(F.col("digest").alias("y"), F.col("hashes").alias("of_y"))
    first = spread_join(turned, left, "x").select("x", "y", "of_x")
    both = spread_join(first, right, "y", counted=turned).select("x", "y", "of_x", "of_y")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            good = []
            for i, (x, y) in enumerate(zip(batch.column(2), batch.column(3))):
                x, y = (np.frombuffer(v.as_buffer(), np.uint64) for v in (x, y))
                common = overlap(x, y)
                if 100 * common >= THRESHOLD * (len(x) + len(y) - common):
                    good.append(i)
            chosen = pa.array(good, pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0).take(chosen), batch.column(1).take(chosen)], names=["a", "b"])

    return both.mapInArrow(lean(work), "a long, b long")


def _counted(docs: DataFrame, pairs: DataFrame, classes: DataFrame, cut: Cuts) -> DataFrame:
    """(a, b) of the pairs that link, by their whole sets."""
    ends = pairs.select(F.col("a").alias("digest")).union(pairs.select("b")).distinct()
    sets = _sets_of(docs, cut(classes.join(ends, "digest").select(F.col("best.row").alias("row"))), cut)
    return cut(_links(pairs, sets, cut))


def linked(docs: DataFrame, cut: Cuts) -> DataFrame:
    """(row, doc_id, n, best): one row per document; ``best`` is the least struct
    (id is null, id, row) of its component, null for empty sets."""
    spark = docs.sparkSession
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    bits = _block_bits(spark)
    order = spark.sparkContext.broadcast(_order(cut(frequent_columns(own, bits)), bits))
    facts = cut(_multiply(_pack(own, order), order))
    order.unpersist()
    documents = facts.where("kind = 0").select(F.col("h").alias("row"), F.col("b").alias("doc_id"), F.col("n_a").alias("n"), F.col("a").alias("digest"))
    long = cut(facts.where("kind = 5").groupBy("a").agg(F.sum("count").alias("long")))
    products = facts.where("kind = 1").unionByName(_pivot_pairs(facts.where("kind = 3")))
    sums = products.groupBy("a", "b").agg(F.any_value("n_a").alias("n_a"), F.any_value("n_b").alias("n_b"), F.sum("count").alias("count"), F.max("top").alias("top"), F.min("low").alias("low"))
    sums = cut(sums)
    pairs = cut(_within_bounds(sums.where(F.col("top") * (100 + THRESHOLD) >= _asked()), long))
    rows = documents.where("digest is not null")
    classes = cut(rows.groupBy("digest").agg(F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "row")).alias("best")))
    links = _counted(own, pairs, classes, cut)
    labels = star_components(links.select(F.col("a").alias("src"), F.col("b").alias("dst")), cut)
    crossing = _cross_pairs(own, _members(facts), labels, classes, cut).join(pairs, ["a", "b"], "left_anti")
    crossing = crossing.join(sums.select("a", "b", "count", "low"), ["a", "b"], "left").withColumn("count", F.coalesce("count", F.lit(0)))
    more = cut(_within_bounds(crossing, long))
    if not more.isEmpty():
        late = _counted(own, more, classes, cut)
        merged = labels.select(F.col("component").alias("src"), F.col("v").alias("dst")).union(late.select("a", "b"))
        labels = star_components(merged, cut)
    tied = cut(labels.join(classes, labels["v"] == classes["digest"]).select("digest", "component", "best"))
    least = tied.groupBy("component").agg(F.min("best").alias("least"))
    of_class = spread_join(tied.select("digest", "component"), least, "component").select("digest", "least")
    named = classes.join(of_class, "digest", "left").select("digest", F.coalesce("least", "best").alias("best"))
    found = spread_join(rows, named, "digest").select("row", "doc_id", "n", "best")
    empty = documents.where("digest is null").select("row", "doc_id", "n", F.lit(None).cast(found.schema["best"].dataType).alias("best"))
    return cut(found.union(empty), keep=True)


def components(docs: DataFrame) -> DataFrame:
    """(doc_id, n_shingles, component_id) per row of ``docs``."""
    with arrow_rows(docs.sparkSession, AT_ONCE), Cuts(docs.sparkSession) as cut:
        found = linked(docs, cut)
    return found.select("doc_id", F.col("n").cast("long").alias("n_shingles"), F.when(F.col("best").isNull(), F.col("doc_id")).otherwise(F.col("best.doc_id")).alias("component_id"))


def one_of_each(docs: DataFrame) -> DataFrame:
    """The rows of which each component keeps one: that of its smallest id, the
    first by row key among equals; null ids come last. Empty texts all stay.
    Columns stay as they were, whatever their names."""
    key = fresh_name(docs, "row")
    with arrow_rows(docs.sparkSession, AT_ONCE), Cuts(docs.sparkSession) as cut:
        found = linked(docs, cut)
        gone = cut(found.where(F.col("row") != F.col("best.row")).select(F.col("row").alias(key)).distinct(), keep=True)
        twice = cut(found.where("n > 0").groupBy("row").count().where("count > 1").select(F.col("row").alias(key)), keep=True)
        few_gone, few_twice, repeated = gone.count() <= BROADCAST_ROWS, twice.count() <= BROADCAST_ROWS, not twice.isEmpty()
    kept = docs.withColumn(key, F.xxhash64(F.col("doc_id").cast("long"), F.col("text")))
    kept = kept.join(F.broadcast(gone) if few_gone else gone, key, "left_anti")
    if repeated:
        again = F.broadcast(twice) if few_twice else twice
        kept = kept.join(again, key, "left_anti").unionByName(kept.join(again, key, "left_semi").dropDuplicates([key]))
    return kept.drop(key)
