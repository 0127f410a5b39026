"""Media columns: payloads as FLAC, written, read, checked and described.

A payload of bytes becomes one mono stream of 8-bit samples in frames of 576.
The writer picks, per frame, a constant, a fixed predictor of order 0 to 2, a
quantised linear predictor, or verbatim samples, and codes residuals as Rice
numbers in four partitions; frames carry a CRC-8 of their header and a CRC-16
of the whole, the stream an MD5 of its samples and a seek table with a point
for every frame. The reader goes by the seek table (or frame by frame where a
stream has none), verifies every checksum, undoes Rice coding and predictors,
and yields PCM blocks with their sample offsets. Both work on thousands of
frames at once: one vector step for each sample position of a frame.

Null texts count as empty; an empty text is one frame of padding. Equal texts
give equal streams and features; repeated rows repeat.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from frontier.llm.common import map_columns

BLOCK = 576
PADDING = 255
RATE = 8000
ORDER = 4
PRECISION, SHIFT = 12, 9
PARTITION_ORDER = 2
FRAMES_AT_ONCE = 2048


def _table(bits: int, polynomial: int) -> np.ndarray:
    """CRC of each byte value, most significant bit first."""
    out = np.arange(256, dtype=np.uint32) << (bits - 8)
    for _ in range(8):
        out = np.where(out & (1 << (bits - 1)), (out << 1) ^ polynomial, out << 1) & ((1 << bits) - 1)
    return out


_CRC8, _CRC16 = _table(8, 0x07), _table(16, 0x8005)


def crc8(rows: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    crc = np.zeros(len(rows), np.uint32)
    for j in range(int(lengths.max(initial=0))):
        crc = np.where(j < lengths, _CRC8[crc ^ rows[:, j]], crc)
    return crc


def crc16(rows: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    crc = np.zeros(len(rows), np.uint32)
    columns, sure = rows.T.copy(), int(lengths.min(initial=0))
    for j in range(int(lengths.max(initial=0))):
        after = _CRC16[(crc >> 8) ^ columns[j]] ^ ((crc << 8) & 0xFFFF)
        crc = after if j < sure else np.where(j < lengths, after, crc)
    return crc


def coded_number(n: int) -> bytes:
    """A frame number in the extended UTF-8 form of frame headers."""
    if n < 0x80:
        return bytes([n])
    tail = []
    while n >= 1 << (6 - len(tail)):
        tail.append(0x80 | n & 0x3F)
        n >>= 6
    return bytes([(0xFF80 >> len(tail)) & 0xFF | n, *reversed(tail)])


def header(number: int) -> bytes:
    """Frame header without its checksum: fixed blocks of 576, rate as in the
    stream's description, mono, 8 bits."""
    return bytes([0xFF, 0xF8, 0x20, 0x02]) + coded_number(number)


def linear_predictors(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Quantised coefficients per frame by the autocorrelation recursion, and
    which frames have usable ones."""
    f = x.astype(np.float64)
    r = np.stack([np.einsum("ij,ij->i", f[:, lag:], f[:, : BLOCK - lag]) for lag in range(ORDER + 1)], 1)
    a = np.zeros((len(x), ORDER))
    error = r[:, 0] + 1e-9
    for i in range(ORDER):
        k = (r[:, i + 1] - (a[:, :i] * r[:, i:0:-1]).sum(1)) / error
        a[:, :i] -= k[:, None] * a[:, :i][:, ::-1]
        a[:, i] = k
        error = np.maximum(error * (1 - k * k), 1e-9)
    q = np.rint(a * (1 << SHIFT))
    limit = 1 << (PRECISION - 1)
    return np.clip(q, -limit, limit - 1).astype(np.int64), (np.abs(q) < limit).all(1)


def _zigzag(r: np.ndarray) -> np.ndarray:
    return np.where(r >= 0, 2 * r, -2 * r - 1)


def encode_frames(x: np.ndarray, numbers: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """Frames of signed samples (rows of 576) as byte rows and their lengths."""
    n = len(x)
    x = x.astype(np.int32)
    heads = [header(i) for i in numbers]
    head_bits = 8 * np.array([len(h) + 1 for h in heads])
    coefficients, usable = linear_predictors(x)
    predicted = np.zeros((n, BLOCK - ORDER), np.int32)
    for i in range(ORDER):
        predicted += coefficients[:, i : i + 1].astype(np.int32) * x[:, ORDER - 1 - i : BLOCK - 1 - i]
    residuals = [x, np.diff(x, axis=1), np.diff(x, 2, axis=1), x[:, ORDER:] - (predicted >> SHIFT)]
    orders = np.array([0, 1, 2, ORDER])
    sums = np.stack([np.abs(r).sum(1) + 64 * o for r, o in zip(residuals, (0, 1, 2, 7))], 1)
    sums[~usable, 3] = 1 << 40
    kind = sums.argmin(1)
    order = orders[kind]
    u = np.zeros((n, BLOCK), np.int64)
    for j, r in enumerate(residuals):
        own = kind == j
        u[own, orders[j] :] = _zigzag(r[own])
    parts = 1 << PARTITION_ORDER
    split = u.reshape(n, parts, BLOCK // parts)
    count = np.full((n, parts), BLOCK // parts)
    count[:, 0] -= order
    costs = np.stack([count * (k + 1) + (split >> k).sum(2) for k in range(15)], 2)
    k = costs.argmin(2)
    fixed_bits = 8 + 8 * order + np.where(kind == 3, 9 + ORDER * PRECISION, 0) + 6
    size = fixed_bits + 4 * parts + costs.min(2).sum(1)
    constant = (x == x[:, :1]).all(1)
    verbatim = ~constant & (size >= 8 + 8 * BLOCK)
    rice = ~constant & ~verbatim
    body = np.where(constant, 16, np.where(verbatim, 8 + 8 * BLOCK, size))
    length = (head_bits + body + 7) // 8 + 2
    bits = np.zeros((n, 8 * int(length.max(initial=0))), np.uint8)

    def put(rows: np.ndarray, at: np.ndarray, value: np.ndarray, width: int) -> None:
        for j in range(width):
            bits[rows, at + j] = value >> (width - 1 - j) & 1

    every = np.arange(n)
    type_code = np.where(constant, 0, np.where(verbatim, 1, np.where(kind < 3, 8 + order, 31 + ORDER)))
    put(every, head_bits, type_code << 1, 8)
    raw = x & 0xFF
    rows = every[constant]
    put(rows, head_bits[rows] + 8, raw[rows, 0], 8)
    for row in every[verbatim]:
        at = head_bits[row] + 8
        bits[row, at : at + 8 * BLOCK] = np.unpackbits(raw[row].astype(np.uint8))
    rows = every[rice]
    if len(rows):
        at = head_bits[rows] + 8
        for i in range(ORDER):
            own = order[rows] > i
            put(rows[own], at[own], raw[rows[own], i], 8)
            at = at + 8 * own
        own = kind[rows] == 3
        linear = rows[own]
        put(linear, at[own], np.full(len(linear), (PRECISION - 1) << 5 | SHIFT), 9)
        for i in range(ORDER):
            put(linear, at[own] + 9 + PRECISION * i, coefficients[linear, i] & ((1 << PRECISION) - 1), PRECISION)
        at = at + np.where(own, 9 + ORDER * PRECISION, 0)
        put(rows, at, np.full(len(rows), PARTITION_ORDER), 6)
        width = BLOCK // parts
        ks = np.repeat(k[rows], width, axis=1)
        coded = u[rows]
        quotient = coded >> ks
        wide = quotient + 1 + ks
        real = np.arange(BLOCK)[None] >= order[rows][:, None]
        wide[~real] = 0
        wide[:, ::width] += 4
        ends = (at + 6)[:, None] + wide.cumsum(1)
        starts = ends - wide
        for p in range(parts):
            put(rows, starts[:, p * width], k[rows, p], 4)
        flat = bits.reshape(-1)
        ends += (rows * bits.shape[1])[:, None]
        flat[(ends - ks - 1)[real]] = 1
        for j in range(int(k[rows].max())):
            own = real & (ks > j)
            flat[(ends - 1 - j)[own]] = (coded >> j & 1)[own]
    out = np.packbits(bits, axis=1)
    for width in set(map(len, heads)):
        own = np.array([len(h) == width for h in heads])
        front = np.frombuffer(b"".join(h for h in heads if len(h) == width), np.uint8).reshape(-1, width)
        out[own, :width] = front
        out[own, width] = crc8(front, np.full(len(front), width))
    check = crc16(out, length - 2)
    out[every, length - 2], out[every, length - 1] = check >> 8, check & 0xFF
    return out, length


def encode(payloads: list[bytes]) -> list[bytes]:
    """Each payload (a positive multiple of 576 bytes) as one FLAC stream."""
    if not payloads:
        return []
    counts = [len(p) // BLOCK for p in payloads]
    samples = (np.frombuffer(b"".join(payloads), np.uint8).astype(np.int16) - 128).astype(np.int8)
    frames = samples.reshape(-1, BLOCK)
    numbers = [i for c in counts for i in range(c)]
    chunks, sizes = [], []
    for a in range(0, len(frames), FRAMES_AT_ONCE):
        rows, length = encode_frames(frames[a : a + FRAMES_AT_ONCE], numbers[a : a + FRAMES_AT_ONCE])
        chunks.append(rows[np.arange(rows.shape[1])[None] < length[:, None]].tobytes())
        sizes.append(length)
    data, sizes = b"".join(chunks), np.concatenate(sizes) if sizes else np.zeros(0, np.int64)
    out, at, frame = [], 0, 0
    for count in counts:
        own = sizes[frame : frame + count]
        pcm = samples[frame * BLOCK : (frame + count) * BLOCK].tobytes()
        info = BLOCK.to_bytes(2, "big") * 2 + int(own.min()).to_bytes(3, "big") + int(own.max()).to_bytes(3, "big")
        info += (RATE << 44 | 7 << 36 | count * BLOCK).to_bytes(8, "big") + hashlib.md5(pcm).digest()
        points = np.zeros(count, np.dtype([("sample", ">u8"), ("offset", ">u8"), ("size", ">u2")]))
        points["sample"], points["size"] = np.arange(count) * BLOCK, BLOCK
        points["offset"][1:] = own.cumsum()[:-1]
        table = points[: 0xFFFFFF // 18].tobytes()
        total = int(own.sum())
        out.append(b"fLaC\x00" + len(info).to_bytes(3, "big") + info + b"\x83" + len(table).to_bytes(3, "big") + table + data[at : at + total])
        at, frame = at + total, frame + count
    return out


class BadStream(ValueError):
    """A stream that breaks the format or fails a checksum."""


def _description(stream: bytes) -> tuple[int, np.ndarray, int, bytes]:
    """Where frames begin, seek offsets, samples and their MD5."""
    if stream[:4] != b"fLaC":
        raise BadStream("no stream marker")
    at, last, samples, md5, seek = 4, False, 0, b"", np.zeros(0, np.int64)
    while not last:
        kind, size = stream[at], int.from_bytes(stream[at + 1 : at + 4], "big")
        block = stream[at + 4 : at + 4 + size]
        last, at = bool(kind & 0x80), at + 4 + size
        if kind & 0x7F == 0:
            packed = int.from_bytes(block[10:18], "big")
            if packed >> 41 & 7 or (packed >> 36 & 31) != 7 or block[:4] != BLOCK.to_bytes(2, "big") * 2:
                raise BadStream("only mono streams of 8 bits in blocks of 576 are read")
            samples, md5 = packed & (1 << 36) - 1, block[18:34]
        elif kind & 0x7F == 3:
            seek = np.frombuffer(block, np.dtype([("sample", ">u8"), ("offset", ">u8"), ("size", ">u2")]))["offset"].astype(np.int64)
    return at, seek, samples, md5


def decode_frames(data: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The samples of the frames that begin at these bytes, and where they end.
    Every checksum is verified."""
    n = len(starts)
    first = int(starts.min())
    data = np.concatenate([data[first:], np.zeros(16, np.uint8)])
    starts = starts - first
    wide = data.astype(np.uint64)
    window = wide[:-4] << 32 | wide[1:-3] << 24 | wide[2:-2] << 16 | wide[3:-1] << 8 | wide[4:]
    set_bits = np.flatnonzero(np.unpackbits(data)).astype(np.int64)
    following = np.append(set_bits, 8 * len(data))
    rank = np.zeros(8 * len(data) + 1, np.int32)
    rank[set_bits + 1] = 1
    np.cumsum(rank, out=rank)
    every = np.arange(n)

    def take(at: np.ndarray, width) -> np.ndarray:
        return (window[at >> 3] << (24 + (at & 7)).astype(np.uint64) >> np.asarray(64 - width).astype(np.uint64)).astype(np.int64)

    def signed(value: np.ndarray, width: int) -> np.ndarray:
        return value - ((value >> (width - 1)) << width)

    lead = data[starts + 4]
    extra = np.zeros(n, np.int64)
    for j in range(1, 7):
        extra += lead >= 0x100 - (1 << (8 - j - 1)) if j > 1 else lead >= 0xC0
    if (data[starts] != 0xFF).any() or (data[starts + 1] != 0xF8).any() or (data[starts + 2] >> 4 != 2).any() or (data[starts + 3] != 2).any():
        raise BadStream("a frame header is not of the kind read here")
    head = 5 + extra
    rows = data[starts[:, None] + np.arange(12)[None]]
    if (crc8(rows, head) != rows[every, head]).any():
        raise BadStream("a header checksum differs")
    at = (starts + head + 1) * 8
    code = take(at, 8) >> 1
    at = at + 8
    x = np.zeros((n, BLOCK), np.int64)
    constant, verbatim = code == 0, code == 1
    linear = code >= 32
    fixed = (code >= 8) & (code <= 12)
    if not (constant | verbatim | linear | fixed).all():
        raise BadStream("a reserved kind of subframe")
    x[constant] = signed(take(at[constant], 8), 8)[:, None]
    at[constant] += 8
    for j in np.flatnonzero(verbatim):
        x[j] = data[at[j] >> 3 : (at[j] >> 3) + BLOCK].astype(np.int8)
    at[verbatim] += 8 * BLOCK
    order = np.where(linear, code - 31, np.where(fixed, code - 8, 0))
    coded = linear | fixed
    for i in range(int(order.max(initial=0))):
        own = coded & (order > i)
        x[own, i] = signed(take(at[own], 8), 8)
        at[own] += 8
    own = np.flatnonzero(linear)
    precision, shift = take(at[own], 4) + 1, take(at[own] + 4, 5)
    at[own] += 9
    weights = np.zeros((len(own), int(order[own].max(initial=0))), np.int64)
    for i in range(weights.shape[1]):
        more = order[own] > i
        value = take(at[own], precision)
        weights[more, i] = (value - ((value >> (precision - 1)) << precision))[more]
        at[own] += precision * more
    rice = np.flatnonzero(coded)
    if len(rice):
        pos, warm = at[rice], order[rice]
        method, partition = take(pos, 2), take(pos + 2, 4)
        if (method > 1).any():
            raise BadStream("a reserved residual coding")
        pos = pos + 6
        width, param = BLOCK >> partition, 4 + method
        k = np.zeros(len(rice), np.int64)
        out = np.zeros((BLOCK, len(rice)), np.int64)
        boundary = np.gcd.reduce(width)
        deepest, late = int(warm.max()), method.max() or partition.max() != partition.min()
        for j in range(BLOCK):
            if j % boundary == 0:
                starts_here = j % width == 0
                if late or not starts_here.all():
                    k = np.where(starts_here, take(pos, param), k)
                    pos = pos + param * starts_here
                else:
                    k = take(pos, 4)
                    pos = pos + 4
                if (k == (1 << param) - 1).any():
                    raise BadStream("escaped partitions are not read")
            end = following[rank[pos]]
            low = take(end + 1, k)
            u = (end - pos) << k | np.where(k > 0, low, 0)
            if j < deepest:
                real = j >= warm
                out[j] = np.where(real, u >> 1 ^ -(u & 1), 0)
                pos = np.where(real, end + 1 + k, pos)
            else:
                out[j] = u >> 1 ^ -(u & 1)
                pos = end + 1 + k
        at[rice] = pos
        residual = out.T
        for o in range(5):
            own_rows = fixed[rice] & (warm == o)
            if own_rows.any():
                r, frames = residual[own_rows], rice[own_rows]
                x[frames] = _undo_fixed(r, x[frames, :o], o)
        if len(own):
            where = np.searchsorted(rice, own)
            history, r = x[own].T.copy(), residual[where].T
            depth = weights.shape[1]
            w, warm_up = weights.T.copy(), warm[where]
            for j in range(1, BLOCK):
                total = np.zeros(len(own), np.int64)
                for i in range(min(depth, j)):
                    total += w[i] * history[j - 1 - i]
                value = r[j] + (total >> shift)
                history[j] = value if j >= depth else np.where(j >= warm_up, value, history[j])
            x[own] = history.T
    ends = (at + 7) >> 3
    lengths = ends - starts
    body = data[np.minimum(starts[:, None] + np.arange(int(lengths.max(initial=0)) + 2)[None], len(data) - 1)]
    check = crc16(body, lengths)
    if (check != (data[ends].astype(np.uint32) << 8 | data[ends + 1])).any():
        raise BadStream("a frame checksum differs")
    return x.astype(np.int16), ends + 2 + first


def _undo_fixed(residual: np.ndarray, warm: np.ndarray, order: int) -> np.ndarray:
    """Samples from residuals by repeated sums: each lower difference starts
    from the warm-up samples' own."""
    level = residual
    for depth in range(order, 0, -1):
        first = np.diff(warm, depth - 1, axis=1)[:, :1]
        level = np.concatenate([np.zeros((len(level), depth - 1), np.int64), first, level[:, depth:]], 1)
        level[:, depth - 1 :] = level[:, depth - 1 :].cumsum(1)
    return level if order else residual


def decode(streams: list[bytes]) -> list[bytes]:
    """The payload bytes of each stream; BadStream where a check fails."""
    out, group, frames = [], [], 0
    for stream in streams:
        found = _description(stream)
        group.append((stream, *found))
        frames += found[2] // BLOCK
        if frames >= FRAMES_AT_ONCE:
            out += _decode_group(group)
            group, frames = [], 0
    return out + _decode_group(group) if group else out


def _decode_group(group: list[tuple[bytes, int, np.ndarray, int, bytes]]) -> list[bytes]:
    data = np.frombuffer(b"".join(s for s, *_ in group), np.uint8)
    bases = np.cumsum([0] + [len(s) for s, *_ in group])
    tables = [base + at + seek for base, (_, at, seek, samples, _) in zip(bases, group) if len(seek) * BLOCK == samples]
    starts = np.concatenate(tables) if tables else np.zeros(0, np.int64)
    blocks = []
    for a in range(0, len(starts), FRAMES_AT_ONCE):
        some = starts[a : a + FRAMES_AT_ONCE]
        end = int(some[-1]) + 4 * BLOCK
        blocks.append(decode_frames(data[:end], some)[0])
    whole = np.concatenate(blocks) if blocks else np.zeros((0, BLOCK), np.int16)
    out, frame = [], 0
    for base, (stream, at, seek, samples, md5) in zip(bases, group):
        count = samples // BLOCK
        if len(seek) == count:
            own = whole[frame : frame + count]
            frame += count
        else:
            parts, next_at = [], np.array([base + at])
            for _ in range(count):
                part, next_at = decode_frames(data[: base + len(stream)], next_at)
                parts.append(part)
            own = np.concatenate(parts)
        pcm = own.astype(np.int8)
        if hashlib.md5(pcm.tobytes()).digest() != md5:
            raise BadStream("the samples' checksum differs")
        out.append((own.reshape(-1) + 128).astype(np.uint8).tobytes())
    return out


def payload(text: str | None) -> tuple[bytes, int]:
    """Bytes of the text padded to whole frames, and how many are its own."""
    data = (text or "").encode()
    blocks = max(1, -(-len(data) // BLOCK))
    return data + bytes([PADDING]) * (blocks * BLOCK - len(data)), len(data)


def described(data: bytes) -> str:
    """Level, peak and zero crossings of the samples, from whole numbers."""
    x = np.frombuffer(data, np.uint8).astype(np.int64) - 128
    crossings = int(((x[1:] < 0) != (x[:-1] < 0)).sum())
    return f"rms={(int((x * x).sum()) / len(x)) ** 0.5:.4f};peak={int(np.abs(x).max())};crossings={crossings};mean={int(x.sum()) / len(x):.4f}"


def store(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, media): each text's payload as a FLAC stream."""

    def work(batch: dict[str, list]) -> dict[str, list]:
        both = [payload(text) for text in batch.pop("text")]
        media, group, held = [], [], 0
        for data, _ in both:
            group.append(data)
            held += len(data)
            if held >= FRAMES_AT_ONCE * BLOCK:
                media += encode(group)
                group, held = [], 0
        return {"doc_id": batch["doc_id"], "n_bytes": [n for _, n in both], "media": media + encode(group)}

    return map_columns(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), "doc_id long, n_bytes long, media binary", work)


def features(stored: DataFrame) -> DataFrame:
    """What the stored streams hold, read back and verified."""

    def work(batch: dict[str, list]) -> dict[str, list]:
        back = decode(batch["media"])
        return {
            "doc_id": batch["doc_id"],
            "n_bytes": batch["n_bytes"],
            "payload_bytes": [len(p) for p in back],
            "payload_sha256": [hashlib.sha256(p).hexdigest() for p in back],
            "tail_crc32": [zlib.crc32(p[-32:]) for p in back],
            "media_bytes": [len(m) for m in batch["media"]],
            "media_sha256": [hashlib.sha256(m).hexdigest() for m in batch["media"]],
            "feature": [described(p) for p in back],
        }

    ddl = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
    return map_columns(stored.select("doc_id", "n_bytes", "media"), ddl, work)


def pcm_blocks(stored: DataFrame, frames: int = 64) -> DataFrame:
    """(doc_id, sample_offset, n_samples, pcm): the samples in blocks of so many
    frames, each found by its offset; the last block may be shorter."""
    size = frames * BLOCK

    def cuts(batch: dict[str, list]) -> Iterator[tuple[int, int, bytes]]:
        for doc_id, data in zip(batch["doc_id"], decode(batch["media"])):
            for a in range(0, len(data), size):
                yield doc_id, a, data[a : a + size]

    def work(batch: dict[str, list]) -> dict[str, list]:
        rows = list(cuts(batch))
        return {"doc_id": [r[0] for r in rows], "sample_offset": [r[1] for r in rows], "n_samples": [len(r[2]) for r in rows], "pcm": [r[2] for r in rows]}

    return map_columns(stored.select("doc_id", "media"), "doc_id long, sample_offset long, n_samples long, pcm binary", work)
