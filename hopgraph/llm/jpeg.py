"""Baseline JPEG in numpy: a reader of DC luminance thumbnails, and a lossless carrier of bytes.

The reader parses markers, Huffman-decodes the scan and keeps the DC coefficient of each luminance block:
one sample for 8 x 8 pixels, with no inverse transform. All restart intervals of all images of a batch are
decoded side by side, one symbol a turn, so numpy works on whole arrays. It reads any baseline (SOF0) file
of 8 bits with one interleaved scan, with any tables, sampling factors and restart intervals.

The writer makes a grey image in which each payload byte is the level of one 8 x 8 block. With a DC quantiser
of 8 a flat block of level s has the coefficient s - 128 exactly, so the thumbnail is the payload. Each row of
blocks is a restart interval. A payload larger than one image holds becomes several images, end to end.

Defined cases: a null text is empty, and its payload 64 zero bytes; a text of any length is stored whole, in as many
images as it needs; equal texts have equal media; null or unreadable media give nulls; repeated rows are rows of their
own; an empty table gives no row; extra columns are ignored, whatever their names.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from hopgraph.llm.batches import bounded, trimmed

#: Blocks in a row of the writer's images, and rows in an image: 65,535 pixels at most on a side.
ROW, ROWS = 64, 8191
#: Bytes of payload that are worked on at once.
STEP = 1 << 20

# Fixed values of the format: the places of the coefficients of a block in the file's order.
_SOI, _EOI, _SOS, _DQT, _DHT, _SOF0, _DRI, _RST0 = 0xD8, 0xD9, 0xDA, 0xDB, 0xC4, 0xC0, 0xDD, 0xD0

# The writer's own Huffman tables: nine DC categories of four bits each; an AC table with the end of block alone.
_DC_BITS, _DC_VALUES = bytes([0, 0, 0, 9] + [0] * 12), bytes(range(9))
_AC_BITS, _AC_VALUES = bytes([1] + [0] * 15), bytes([0])


def _marker(code: int, body: bytes = b"") -> bytes:
    return bytes([0xFF, code]) + (struct.pack(">H", len(body) + 2) + body if code not in (_SOI, _EOI) else b"")


def _head(rows: int) -> bytes:
    return b"".join([
        _marker(_SOI),
        _marker(_DQT, bytes([0]) + bytes([8] * 64)),
        _marker(_SOF0, struct.pack(">BHHB", 8, rows * 8, ROW * 8, 1) + bytes([1, 0x11, 0])),
        _marker(_DHT, bytes([0x00]) + _DC_BITS + _DC_VALUES),
        _marker(_DHT, bytes([0x10]) + _AC_BITS + _AC_VALUES),
        _marker(_DRI, struct.pack(">H", ROW)),
        _marker(_SOS, bytes([1, 1, 0x00, 0, 63, 0])),
    ])


def _symbol_bits() -> tuple[np.ndarray, np.ndarray]:
    """For each difference -255..255: its bits with the end of block, and how many."""
    bits, size = np.zeros((511, 13), dtype=np.uint8), np.zeros(511, dtype=np.int64)
    for k, d in enumerate(range(-255, 256)):
        category = abs(d).bit_length()
        value = d if d > 0 else d + (1 << category) - 1
        text = f"{category:04b}" + (f"{value:0{category}b}" if category else "") + "0"
        size[k] = len(text)
        bits[k, : len(text)] = [int(c) for c in text]
    return bits, size


_BITS, _SIZE = _symbol_bits()


def _scan_rows(payload: np.ndarray) -> list[bytes]:
    """The entropy-coded bytes of each row of blocks, stuffed; the payload is a multiple of ROW."""
    level = payload.astype(np.int16).reshape(-1, ROW) - 128
    index = np.diff(level, axis=1, prepend=np.int16(0)) + 255
    used = _SIZE[index].sum(axis=1)
    pad = -used % 8
    held = np.concatenate([_BITS[index].reshape(len(level), -1), np.ones((len(level), 7), dtype=np.uint8)], axis=1)
    real = np.concatenate([(np.arange(13)[None, None, :] < _SIZE[index][:, :, None]).reshape(len(level), -1), np.arange(7)[None, :] < pad[:, None]], axis=1)
    packed = np.packbits(held[real]).tobytes()
    ends = np.cumsum((used + pad) // 8).tolist()
    return [packed[a:b].replace(b"\xff", b"\xff\x00") for a, b in zip([0, *ends], ends)]  # noqa: B905


def encode(payloads: list[bytes]) -> list[bytes]:
    """Each payload, a positive multiple of 64 bytes, as one or more images end to end."""
    rows: list[bytes] = []
    whole = b"".join(payloads)
    for at in range(0, len(whole), STEP):
        rows += _scan_rows(np.frombuffer(whole[at : at + STEP], dtype=np.uint8))
    restart = [bytes([0xFF, _RST0 + k]) for k in range(8)]
    out, at = [], 0
    for payload in payloads:
        n, parts = len(payload) // ROW, []
        for first in range(0, n, ROWS):
            some = rows[at + first : at + min(first + ROWS, n)]
            parts.append(_head(len(some)))
            for k, row in enumerate(some[:-1]):
                parts += (row, restart[k % 8])
            parts += (some[-1], _marker(_EOI))
        out.append(b"".join(parts))
        at += n
    return out


@dataclass
class Frame:
    """What the markers of one image say, and where its restart intervals lie in the buffer."""

    width: int
    height: int
    dc_step: int  # quantiser of the luminance DC
    across: int  # luminance blocks in a row, whole units included
    down: int
    per_unit: tuple[int, int]  # luminance blocks of a unit, across and down
    units: tuple[int, int]
    blocks: list[tuple[int, int, int, int]]  # of a unit: component, place in it, DC table, AC table
    tables: dict[tuple[int, int], np.ndarray]
    interval: int  # units in a restart interval
    scans: list[bytes] = field(default_factory=list)


def _lookup(bits: bytes, values: bytes) -> np.ndarray:
    """For each 16 bits ahead: the length of the code they begin with times 256, plus its symbol."""
    table, code, k = np.zeros(1 << 16, dtype=np.int32), 0, 0
    for length in range(1, 17):
        for _ in range(bits[length - 1]):
            table[code << (16 - length) : (code + 1) << (16 - length)] = length << 8 | values[k]
            code, k = code + 1, k + 1
        code <<= 1
    return table


_known: dict[bytes, np.ndarray] = {}


def parse(data: bytes, at: int = 0) -> tuple[Frame, int]:
    """The image that begins at `at`, and where the next one may begin."""
    if data[at : at + 2] != b"\xff\xd8":
        raise ValueError("no image begins here")
    at += 2
    steps: dict[int, int] = {}
    tables: dict[tuple[int, int], np.ndarray] = {}
    interval, size, parts = 0, (0, 0), []
    while True:
        if data[at] != 0xFF:
            raise ValueError("a marker was expected")
        code = data[at + 1]
        if code == 0xFF:
            at += 1
            continue
        if code == _EOI:
            raise ValueError("the image has no scan")
        length = struct.unpack_from(">H", data, at + 2)[0]
        body = data[at + 4 : at + 2 + length]
        at += 2 + length
        if code == _DQT:
            k = 0
            while k < len(body):
                wide = body[k] >> 4
                steps[body[k] & 15] = struct.unpack_from(">H", body, k + 1)[0] if wide else body[k + 1]
                k += 65 + 64 * wide
        elif code == _DHT:
            k = 0
            while k < len(body):
                n = sum(body[k + 1 : k + 17])
                raw = body[k + 1 : k + 17 + n]
                if raw not in _known:
                    _known[raw] = _lookup(raw[:16], raw[16:])
                tables[(body[k] >> 4, body[k] & 15)] = _known[raw]
                k += 17 + n
        elif code == _DRI:
            interval = struct.unpack(">H", body)[0]
        elif code == _SOF0:
            if body[0] != 8:
                raise ValueError("samples must have 8 bits")
            size = struct.unpack_from(">HH", body, 1)
            parts = [(body[k], body[k + 1] >> 4, body[k + 1] & 15, body[k + 2]) for k in range(6, len(body), 3)]
        elif 0xC1 <= code <= 0xCF and code not in (0xC8, 0xCC):
            raise ValueError("only baseline images are read")
        elif code == _SOS:
            break
    n = body[0]
    if n != len(parts):
        raise ValueError("only one interleaved scan is read")
    chosen = {body[1 + 2 * k]: (body[2 + 2 * k] >> 4, body[2 + 2 * k] & 15) for k in range(n)}
    height, width = size
    if n == 1:  # a scan of one component isn't interleaved: its unit is one block
        parts = [(parts[0][0], 1, 1, parts[0][3])]
    hmax, vmax = max(p[1] for p in parts), max(p[2] for p in parts)
    units = (-(-width // (8 * hmax)), -(-height // (8 * vmax)))
    blocks = [(c, k, *chosen[p[0]]) for c, p in enumerate(parts) for k in range(p[1] * p[2])]
    _, h, v, q = parts[0]
    frame = Frame(width, height, steps[q], units[0] * h, units[1] * v, (h, v), units, blocks, tables, interval or units[0] * units[1])
    while True:  # to the next marker; FF 00 is a byte, RST parts the intervals
        end = data.find(b"\xff", at)
        while end >= 0 and data[end + 1] == 0:
            end = data.find(b"\xff", end + 2)
        if end < 0:
            raise ValueError("the scan doesn't end")
        frame.scans.append(data[at:end].replace(b"\xff\x00", b"\xff"))
        at = end + 2
        if not _RST0 <= data[end + 1] < _RST0 + 8:
            break
    while data[at - 2 : at] != b"\xff\xd9":
        at = data.index(b"\xff", at) + 2
    return frame, at


def _decode(frames: list[Frame]) -> list[np.ndarray]:
    """The luminance DC values of each frame, block by block; frames have the same unit and tables."""
    model = frames[0]
    scans, total, owner = [], [], []
    for f, frame in enumerate(frames):
        left = frame.units[0] * frame.units[1]
        for s in frame.scans:
            scans.append(s)
            total.append(min(frame.interval, left) * len(frame.blocks))
            owner.append(f)
            left -= total[-1] // len(frame.blocks)
        if left:
            raise ValueError("restart intervals are missing")
    data = np.frombuffer(b"".join(s + b"\0\0\0\0" for s in scans), dtype=np.uint8).astype(np.uint32)
    word = np.zeros(data.size, dtype=np.uint32)  # 32 bits from each byte on
    word[:-3] = data[:-3] << np.uint32(24) | data[1:-2] << np.uint32(16) | data[2:-1] << np.uint32(8) | data[3:]
    sizes = np.array([len(s) + 4 for s in scans], dtype=np.int64)
    begin = (np.cumsum(sizes) - sizes) * 8
    total = np.array(total, dtype=np.int64)
    luma = sum(b[0] == 0 for b in model.blocks)
    components = max(b[0] for b in model.blocks) + 1
    out_at = np.cumsum(total // len(model.blocks) * luma)
    out_at -= total // len(model.blocks) * luma
    out = np.zeros(int((total // len(model.blocks) * luma).sum()), dtype=np.int32)
    which = sorted({(0, b[2]) for b in model.blocks} | {(1, b[3]) for b in model.blocks})
    table = np.concatenate([model.tables[k] for k in which])
    dc_of = np.array([which.index((0, b[2])) << 16 for b in model.blocks])
    ac_of = np.array([which.index((1, b[3])) << 16 for b in model.blocks])
    component = np.array([b[0] for b in model.blocks])
    simple = len(model.blocks) == 1
    live = np.arange(len(scans))
    pos, done, k = begin.copy(), np.zeros(len(scans), dtype=np.int64), np.zeros(len(scans), dtype=np.int64)
    written, last = out_at.copy(), np.zeros((components, len(scans)), dtype=np.int64)
    limit = begin + (sizes - 4) * 8
    while live.size:
        p = pos[live]
        if (p > limit[live] + 7).any():
            raise ValueError("a scan ends too soon")
        block = 0 if simple else done[live] % len(model.blocks)
        dc = k[live] == 0
        ahead = (word[p >> 3] << (p & 7).astype(np.uint32)) >> np.uint32(16)
        entry = table[np.where(dc, dc_of[block], ac_of[block]) + ahead.astype(np.int64)]
        length, symbol = entry >> 8, entry & 255
        if not length.all():
            raise ValueError("a code is not in its table")
        p = p + length
        extra = np.where(dc, symbol, symbol & 15).astype(np.int64)
        if dc.any():
            here = live[dc]
            s, q = extra[dc], p[dc]
            raw = ((word[q >> 3] << (q & 7).astype(np.uint32)) >> np.uint32(16)).astype(np.int64) >> (16 - s)
            value = np.where(raw < (1 << s) >> 1, raw - (1 << s) + 1, raw)
            c = component[0] if simple else component[block[dc]]
            last[c, here] += value
            light = here if simple else here[c == 0]
            out[written[light]] = last[0, light]
            written[light] += 1
        pos[live] = p + extra
        step = np.where(dc, 1, np.where(symbol == 0, 64, (symbol >> 4) + 1))
        k[live] += step
        over = k[live] >= 64
        ended = live[over]
        k[ended] = 0
        done[ended] += 1
        if over.any():
            live = live[done[live] < total[live]]
    ends = np.zeros(len(frames) + 1, dtype=np.int64)
    np.add.at(ends, np.array(owner) + 1, total // len(model.blocks) * luma)
    ends = np.cumsum(ends)
    return [out[a:b] for a, b in zip(ends[:-1], ends[1:], strict=True)]


def thumbnails(media: list[bytes]) -> list[list[tuple[int, int, np.ndarray]]]:
    """For each stored value its images: width, height and the DC luminance samples, 8 bits, in rows."""
    frames, of = [], []
    for m, data in enumerate(media):
        at = 0
        while at < len(data):
            frame, at = parse(data, at)
            frames.append(frame)
            of.append(m)
    groups: dict[tuple, list[int]] = {}
    for k, frame in enumerate(frames):
        groups.setdefault((tuple(frame.blocks), tuple(sorted((key, id(t)) for key, t in frame.tables.items()))), []).append(k)
    out: list[list[tuple[int, int, np.ndarray]]] = [[] for _ in media]
    values: dict[int, np.ndarray] = {}
    for group in groups.values():
        some, size = [], 0
        for k in group:  # so many at once that the arrays stay in a cache
            some.append(k)
            size += sum(map(len, frames[k].scans))
            if size > STEP:
                values.update(zip(some, _decode([frames[x] for x in some]), strict=True))
                some, size = [], 0
        if some:
            values.update(zip(some, _decode([frames[x] for x in some]), strict=True))
    for k, (frame, m) in enumerate(zip(frames, of, strict=True)):
        h, v = frame.per_unit
        dc = values[k].reshape(frame.units[1], frame.units[0], v, h).transpose(0, 2, 1, 3).reshape(frame.down, frame.across)
        level = np.clip(np.rint(dc * frame.dc_step / 8) + 128, 0, 255).astype(np.uint8)
        out[m].append((frame.width, frame.height, level[: -(-frame.height // 8), : -(-frame.width // 8)]))
    return out


def difference_hash(thumbnail: np.ndarray) -> str:
    """64 bits as hex: whether each cell of an 8 x 9 reduction is darker than its right neighbour."""
    rows = np.linspace(0, thumbnail.shape[0], 9).astype(int)[:8]
    columns = np.linspace(0, thumbnail.shape[1], 10).astype(int)[:9]
    # a cell of no rows or columns, in a tiny image, takes the next one's first
    sums = np.add.reduceat(np.add.reduceat(thumbnail.astype(np.int64), rows, axis=0), columns, axis=1)
    height = np.diff(np.append(rows, thumbnail.shape[0])).clip(1)
    width = np.diff(np.append(columns, thumbnail.shape[1])).clip(1)
    mean = sums / (height[:, None] * width[None, :])
    return np.packbits(mean[:, :-1] < mean[:, 1:]).tobytes().hex()


def payload_of(text: str | None) -> tuple[int, bytes]:
    """Bytes of the text, and these with zeros up to a positive multiple of 64."""
    raw = (text or "").encode()
    return len(raw), raw.ljust(max(64, -(-len(raw) // 64) * 64), b"\0")


def store_media(docs: DataFrame, keep: list[Column], text: str = "text", media: str = "media") -> DataFrame:
    """`keep`, n_bytes and a binary column of images that hold each whole text."""
    chosen = docs.select(*keep, F.col(text).alias("__text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 256):
                batch = whole.slice(at, 256)
                pairs = [payload_of(t) for t in batch.column(batch.num_columns - 1).to_pylist()]
                yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array([n for n, _ in pairs], pa.int64()), pa.array(encode([p for _, p in pairs]), pa.binary())], [*batch.schema.names[:-1], "n_bytes", media])

    return bounded(chosen).mapInArrow(trimmed(run), StructType(chosen.schema.fields[:-1]).add("n_bytes", "long").add(media, "binary"))


def media_features(stored: DataFrame, keep: list[Column], media: str = "media") -> DataFrame:
    """`keep`, then what the stored bytes say when they are read back: payload_bytes, payload_sha256,
    tail_crc32, media_bytes, media_sha256, n_images, width, height, thumbnail_hash, feature.

    Null or unreadable media give nulls, and media_bytes and media_sha256 where there are bytes.
    """
    chosen = stored.select(*keep, F.col(media).alias("__media"))
    added = [("payload_bytes", pa.int64(), "long"), ("payload_sha256", pa.string(), "string"), ("tail_crc32", pa.int64(), "long"), ("media_bytes", pa.int64(), "long"), ("media_sha256", pa.string(), "string"), ("n_images", pa.int64(), "long"), ("width", pa.int64(), "long"), ("height", pa.int64(), "long"), ("thumbnail_hash", pa.string(), "string"), ("feature", pa.string(), "string")]

    def read(data: list[bytes]) -> list[list | None]:
        try:
            return list(thumbnails(data))
        except (ValueError, IndexError, KeyError, struct.error):
            if len(data) < 2:
                return [None] * len(data)
            return [x for one in data for x in read([one])]

    def row(data: bytes | None, images) -> tuple:
        if data is None:
            return (None,) * 10
        own = (len(data), hashlib.sha256(data).hexdigest())
        if not images:
            return (None, None, None, *own, None, None, None, None, None)
        payload = b"".join(t.tobytes() for _, _, t in images)
        width, height, thumbnail = images[0]
        marks = "".join(difference_hash(t) for _, _, t in images)
        mark = marks if len(images) == 1 else hashlib.sha256(marks.encode()).hexdigest()[:16]
        return (len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]), *own, len(images), width, height, mark, f"{width}x{height}x{len(images)}:{mark}")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 256):
                batch = whole.slice(at, 256)
                data = batch.column(batch.num_columns - 1).to_pylist()
                real = [k for k, x in enumerate(data) if x is not None]
                images = dict(zip(real, read([data[k] for k in real]), strict=True))
                rows = [row(x, images.get(k)) for k, x in enumerate(data)]
                yield pa.RecordBatch.from_arrays([*batch.columns[:-1], *(pa.array(v, t) for v, (_, t, _) in zip(zip(*rows, strict=True), added, strict=True))], [*batch.schema.names[:-1], *(n for n, _, _ in added)])

    schema = StructType(chosen.schema.fields[:-1])
    for name, _, kind in added:
        schema = schema.add(name, kind)
    return bounded(chosen).mapInArrow(trimmed(run), schema)


def op2_jpeg_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every text as JPEG, read back: doc_id, n_bytes, payload and media digests, feature."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    stored = store_media(docs, [F.col("doc_id").cast("long").alias("doc_id")])
    return media_features(stored, [F.col("doc_id"), F.col("n_bytes")])
