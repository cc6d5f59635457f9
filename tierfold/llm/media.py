"""Media columns: baseline JPEG, its DC-only luminance thumbnail, dimensions and thumbnail hashes.

The reader parses markers, splits a scan at its restart markers and Huffman-decodes all segments of a batch in step,
one symbol of each at a time, in numpy; AC values are skipped and DC values give a thumbnail of an eighth of the size.
The writer stores bytes without loss: each byte is one flat 8x8 block, so that its DC value, at a quantiser of 8, is
the byte less 128 and the thumbnail is the payload.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

UNIT, SIDE = 576, 24  # a payload's unit is 24 x 24 samples
RESTART = 72  # blocks of a restart interval
FRAME_UNITS = 341  # 24 * 8 * 341 = 65,472 lines; a JPEG has 65,535 at most
FILL = 255
# Our Huffman tables. DC categories in order of code, codes by length; AC has only the end of block.
DC_COUNTS, DC_SYMBOLS = [0, 0, 6, 2, 1], [5, 6, 4, 3, 7, 2, 1, 0, 8]
AC_COUNTS, AC_SYMBOLS = [1], [0]
#: Payload bytes that are encoded and decoded at once.
STEP_BYTES = 3_000_000


def canonical(counts: list[int], symbols: list[int]) -> list[tuple[int, int, int]]:
    """(symbol, code, length) in order of code."""
    out, code, at = [], 0, 0
    for length, n in enumerate(counts, 1):
        for s in symbols[at : at + n]:
            out.append((s, code, length))
            code += 1
        at += n
        code <<= 1
    return out


def lookup(counts: list[int], symbols: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """Symbol and code length by the next 16 bits; length 0 marks a code that the table does not have."""
    sym, length = np.zeros(65536, np.int64), np.zeros(65536, np.int64)
    for s, code, n in canonical(counts, symbols):
        sym[code << (16 - n) : (code + 1) << (16 - n)] = s
        length[code << (16 - n) : (code + 1) << (16 - n)] = n
    return sym, length


def _dc_codes() -> tuple[np.ndarray, np.ndarray]:
    """Bits and their number for each DC difference plus 255, with the end of block after it."""
    by = {s: (code, n) for s, code, n in canonical(DC_COUNTS, DC_SYMBOLS)}
    bits, sizes = np.zeros(511, np.int64), np.zeros(511, np.int64)
    for d in range(-255, 256):
        cat = abs(d).bit_length()
        code, n = by[cat]
        low = d if d >= 0 else d + (1 << cat) - 1
        bits[d + 255], sizes[d + 255] = ((code << cat) | low) << 1, n + cat + 1
    return bits, sizes


DC_BITS, DC_SIZES = _dc_codes()


def segment(marker: int, body: bytes) -> bytes:
    return struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body


def header(units: int) -> bytes:
    table = lambda kind, counts, symbols: bytes([kind, *counts, *[0] * (16 - len(counts)), *symbols])
    return b"".join((
        b"\xff\xd8",
        segment(0xE0, b"JFIF\0\x01\x01\0\0\x01\0\x01\0\0"),
        segment(0xDB, bytes([0, *[8] * 64])),
        segment(0xC0, struct.pack(">BHHB", 8, units * SIDE * 8, SIDE * 8, 1) + bytes([1, 0x11, 0])),
        segment(0xC4, table(0x00, DC_COUNTS, DC_SYMBOLS) + table(0x10, AC_COUNTS, AC_SYMBOLS)),
        segment(0xDD, struct.pack(">H", RESTART)),
        segment(0xDA, bytes([1, 1, 0, 0, 63, 0])),
    ))


def padded(data: bytes) -> bytes:
    """data and bytes 255 up to a positive multiple of 576."""
    return data + bytes([FILL]) * (max(1, -(-len(data) // UNIT)) * UNIT - len(data))


def encode(payloads: list[bytes]) -> list[bytes]:
    """Each payload, a multiple of 576 bytes, as one JPEG or, beyond 196,416 bytes, several in a row."""
    values = np.frombuffer(b"".join(payloads), np.uint8).reshape(-1, RESTART).astype(np.int64) - 128
    lanes = len(values)
    diff = values.copy()
    diff[:, 1:] -= values[:, :-1]
    bits, sizes = DC_BITS[diff + 255], DC_SIZES[diff + 255]
    ends = np.cumsum(sizes, axis=1)
    n_bytes = (ends[:, -1] + 7) >> 3
    base = np.concatenate(([0], np.cumsum(n_bytes)))
    raw = np.zeros(base[-1] + 4, np.uint8)
    starts = ends - sizes
    shift = 24 - (starts & 7) - sizes
    window = bits << shift
    at = base[:-1, None] + (starts >> 3)
    for k in range(RESTART):  # the lanes' bytes are apart, so that no index occurs twice
        p, w = at[:, k], window[:, k]
        raw[p] |= (w >> 16).astype(np.uint8)
        raw[p + 1] |= ((w >> 8) & 255).astype(np.uint8)
        raw[p + 2] |= (w & 255).astype(np.uint8)
    raw = raw[: base[-1]]
    raw[base[1:] - 1] |= ((1 << (n_bytes * 8 - ends[:, -1])) - 1).astype(np.uint8)  # fill bits are ones
    # Byte 255 is followed by a zero; each lane by a restart marker or, in a frame's end, by the end of the image.
    full = raw == 255
    lane = np.repeat(np.arange(lanes), n_bytes)
    to = np.arange(len(raw)) + np.cumsum(full) - full + 2 * lane
    stop = np.cumsum(np.add.reduceat(full.astype(np.int64), base[:-1]) + n_bytes + 2)
    out = np.zeros(stop[-1], np.uint8)
    out[to] = raw
    per_unit = UNIT // RESTART
    units = [len(p) // UNIT for p in payloads]
    frames = [[min(FRAME_UNITS, n - i) for i in range(0, n, FRAME_UNITS)] for n in units]
    lengths = np.array([u * per_unit for f in frames for u in f])
    first = np.repeat(np.cumsum(lengths) - lengths, lengths)
    marker = 0xD0 + ((np.arange(lanes) - first) & 7)
    marker[np.cumsum(lengths) - 1] = 0xD9
    out[stop - 2], out[stop - 1] = 255, marker
    scans, done, at_lane, at_byte = out.tobytes(), [], 0, 0
    for f in frames:
        parts = []
        for u in f:
            at_lane += u * per_unit
            end = int(stop[at_lane - 1])
            parts += [header(u), scans[at_byte:end]]
            at_byte = end
        done.append(b"".join(parts))
    return done


@dataclass
class Frame:
    """A JPEG's headers and the entropy-coded bytes of its scan."""

    width: int = 0
    height: int = 0
    components: list = field(default_factory=list)  # (id, h, v, quantiser)
    scan: list = field(default_factory=list)  # (component's place, DC table, AC table)
    quant: dict = field(default_factory=dict)  # id → DC quantiser
    tables: dict = field(default_factory=dict)  # (class, id) → (counts, symbols)
    restart: int = 0
    data: bytes = b""

    @property
    def pattern(self) -> tuple:
        """The component's place of each block of an MCU."""
        if len(self.scan) == 1:
            return (0,)
        return tuple(k for k, (c, _, _) in enumerate(self.scan) for _ in range(self.components[c][1] * self.components[c][2]))

    @property
    def mcus(self) -> tuple[int, int]:
        """MCUs across and down."""
        h, v = (1, 1) if len(self.scan) == 1 else (max(c[1] for c in self.components), max(c[2] for c in self.components))
        return -(-self.width // (8 * h)), -(-self.height // (8 * v))


def parse(data: bytes) -> list[Frame]:
    """The baseline JPEGs that data holds one after another. Raises ValueError where it isn't one."""
    frames, at = [], 0
    while at < len(data):
        if data[at : at + 2] != b"\xff\xd8":
            raise ValueError("no start of image")
        f, at = Frame(), at + 2
        while True:
            if at + 4 > len(data) or data[at] != 255:
                raise ValueError("a marker is missing")
            kind, size = data[at + 1], int.from_bytes(data[at + 2 : at + 4], "big")
            body, at = data[at + 4 : at + 2 + size], at + 2 + size
            if kind == 0xDB:
                while body:
                    wide = body[0] >> 4
                    f.quant[body[0] & 15] = int.from_bytes(body[1 : 2 + wide], "big")
                    body = body[1 + 64 * (1 + wide) :]
            elif kind in (0xC0, 0xC1):
                bits, f.height, f.width, n = struct.unpack(">BHHB", body[:6])
                f.components = [(body[6 + 3 * i], body[7 + 3 * i] >> 4, body[7 + 3 * i] & 15, body[8 + 3 * i]) for i in range(n)]
                if bits != 8 or not f.height or not f.width or not all(h and v for _, h, v, _ in f.components):
                    raise ValueError("not 8 bits a sample, or no size")
            elif 0xC2 <= kind <= 0xCF and kind not in (0xC4, 0xC8, 0xCC):
                raise ValueError("not baseline")
            elif kind == 0xC4:
                while body:
                    counts = list(body[1:17])
                    f.tables[body[0] >> 4, body[0] & 15] = (counts, list(body[17 : 17 + sum(counts)]))
                    body = body[17 + sum(counts) :]
            elif kind == 0xDD:
                f.restart = int.from_bytes(body[:2], "big")
            elif kind == 0xDA:
                ids = [c[0] for c in f.components]
                f.scan = [(ids.index(body[1 + 2 * i]), body[2 + 2 * i] >> 4, body[2 + 2 * i] & 15) for i in range(body[0])]
                break
        if not f.components or f.scan[0][0] != 0 or (len(f.components) > 1) != (len(f.scan) > 1):
            raise ValueError("the first scan does not hold the luminance with all components")
        start = at
        while True:
            at = data.find(b"\xff", at)
            if at < 0 or at + 1 >= len(data):
                raise ValueError("no end of image")
            if data[at + 1] == 0 or 0xD0 <= data[at + 1] <= 0xD7:
                at += 2
                continue
            if data[at + 1] != 0xD9:
                raise ValueError("more than one scan")
            break
        f.data = data[start:at]
        at += 2
        frames.append(f)
    if not frames:
        raise ValueError("no image")
    return frames


def _in_step(frames: list[Frame]) -> list[np.ndarray]:
    """DC values of the first component's blocks in scan order, for frames with the same tables and block pattern."""
    f0 = frames[0]
    pattern = f0.pattern
    dc = [lookup(*f0.tables[0, t]) for _, t, _ in f0.scan]
    ac = [lookup(*f0.tables[1, t]) for _, _, t in f0.scan]
    raw = np.frombuffer(b"".join(f.data + b"\xff\xd0" for f in frames), np.uint8)
    nxt = np.append(raw[1:], 0)
    full = raw == 255
    mark = full & (nxt >= 0xD0) & (nxt <= 0xD7)
    after = np.concatenate(([False], mark[:-1]))
    stuffed = np.concatenate(([False], full[:-1])) & (raw == 0)
    keep = ~(mark | after | stuffed)
    kept = np.concatenate(([0], np.cumsum(keep)))
    starts = kept[np.concatenate(([0], np.nonzero(mark)[0][:-1] + 2))]
    bytes_ = np.concatenate((raw[keep], np.full(8, 255, np.uint8))).astype(np.uint64)
    n = len(bytes_) - 5
    words = np.zeros(n, np.uint64)
    for k in range(5):
        words |= bytes_[k : k + n] << np.uint64(32 - 8 * k)
    blocks = []
    for f in frames:
        across, down = f.mcus
        left, each = across * down, f.restart or across * down
        blocks += [min(each, left - i) for i in range(0, left, each)]
    if len(blocks) != len(starts):
        raise ValueError("restart markers do not fit the size")
    count = np.array(blocks)
    pos = starts.astype(np.int64) * 8
    pred = np.zeros((len(f0.scan), len(count)), np.int64)
    own = sum(1 for k in pattern if k == 0)
    out = np.zeros((len(count), int(count.max()) * own), np.int32)
    same = bool((count == count[0]).all())
    lanes = np.arange(len(count))

    def take(p: np.ndarray, table: tuple) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        byte = p >> 3
        if byte.size and int(byte.max()) >= n:
            raise ValueError("the scan ends early")
        x = words[byte] << (24 + (p & 7)).astype(np.uint64)
        peek = (x >> np.uint64(48)).astype(np.int64)
        size = table[1][peek]
        if not size.all():
            raise ValueError("a code is not in its table")
        return x << size.astype(np.uint64), table[0][peek], size

    for m in range(int(count.max())):
        live = lanes if same else np.nonzero(count > m)[0]
        done = 0
        for k in pattern:
            p = pos[live]
            x, cat, size = take(p, dc[k])
            value = (x >> np.uint64(32)).astype(np.int64) >> (32 - cat)
            value = np.where((cat > 0) & (value < (1 << np.maximum(cat - 1, 0))), value - (1 << cat) + 1, value)
            pred[k, live] += value
            if k == 0:
                out[live, m * own + done] = pred[0, live]
                done += 1
            p = p + size + cat
            rest, index = np.arange(len(live)), np.ones(len(live), np.int64)
            while rest.size:
                _, sym, size = take(p[rest], ac[k])
                p[rest] += size + (sym & 15)
                index[rest] += (sym >> 4) + 1
                rest = rest[(sym != 0) & (index[rest] < 64)] if (sym != 0).any() else rest[:0]
            pos[live] = p
    rows, at = [], 0
    for f in frames:
        across, down = f.mcus
        lanes_of = -(-(across * down) // (f.restart or across * down))
        rows.append(np.concatenate([out[j, : count[j] * own] for j in range(at, at + lanes_of)]) if lanes_of > 1 and not same else out[at : at + lanes_of].reshape(-1)[: across * down * own])
        at += lanes_of
    return rows


def thumbnails(frames: list[Frame]) -> list[np.ndarray]:
    """The luminance of each frame at an eighth of its size, from DC values only."""
    out: list = [None] * len(frames)
    groups: dict = {}
    for i, f in enumerate(frames):
        groups.setdefault((f.pattern, tuple(f.scan), str(sorted(f.tables.items()))), []).append(i)
    for members in groups.values():
        for i, values in zip(members, _in_step([frames[i] for i in members]), strict=True):
            f = frames[i]
            across, down = f.mcus
            _, h, v, q = f.components[0]
            if len(f.scan) == 1:
                h = v = 1
            grid = values.reshape(down, across, v, h).transpose(0, 2, 1, 3).reshape(down * v, across * h)
            top = (max(c[1] for c in f.components), max(c[2] for c in f.components)) if len(f.scan) > 1 else (1, 1)
            wide, high = -(-f.width * h // (8 * top[0])), -(-f.height * v // (8 * top[1]))
            out[i] = np.clip((grid[:high, :wide] * f.quant[q] + 4 + 1024) // 8, 0, 255).astype(np.uint8)
    return out


def thumbnail_hash(image: np.ndarray) -> str:
    """16 hex digits: a bit for each cell of an 8 x 8 grid, 1 where its mean is above the image's."""
    rows, cols = (np.minimum(np.arange(9) * n // 8, n) for n in image.shape)
    sums = np.zeros((image.shape[0] + 1, image.shape[1] + 1), np.int64)
    sums[1:, 1:] = image.astype(np.int64).cumsum(0).cumsum(1)
    r0, c0 = np.minimum(rows[:-1], image.shape[0] - 1), np.minimum(cols[:-1], image.shape[1] - 1)
    r1, c1 = np.maximum(rows[1:], r0 + 1), np.maximum(cols[1:], c0 + 1)
    cell = sums[np.ix_(r1, c1)] - sums[np.ix_(r0, c1)] - sums[np.ix_(r1, c0)] + sums[np.ix_(r0, c0)]
    area = np.outer(r1 - r0, c1 - c0)
    return np.packbits(cell * image.size > sums[-1, -1] * area).tobytes().hex()


def read_media(media: list[bytes]) -> list[tuple[bytes, str]]:
    """(samples of the thumbnail, feature) of each stored form; a feature is size and thumbnail hash."""
    parsed = [parse(m) for m in media]
    thumbs = thumbnails([f for p in parsed for f in p])
    out, at = [], 0
    for p in parsed:
        own, at = thumbs[at : at + len(p)], at + len(p)
        image = own[0] if len(own) == 1 else np.concatenate(own)
        out.append((image.tobytes(), f"{p[0].width}x{sum(f.height for f in p)}:{thumbnail_hash(image)}"))
    return out


def steps(sizes: list[int]) -> Iterator[tuple[int, int]]:
    """Row ranges whose sizes add up to STEP_BYTES or, for the last of a range, more."""
    start = held = 0
    for i, n in enumerate(sizes):
        held += n
        if held >= STEP_BYTES or i == len(sizes) - 1:
            yield start, i + 1
            start, held = i + 1, 0


def media_columns(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", with_media: bool = False) -> DataFrame:
    """Store each text as JPEG, read that back and return id, n_bytes, payload_bytes, payload_sha256, tail_crc32,
    media_bytes, media_sha256, feature and, with_media, the stored form.

    Null and empty texts store one unit of fill. Repeated rows stay repeated; other columns are not carried. A text is
    held once with its stored form; batches of texts are cut at STEP_BYTES.
    """
    names = ["n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"] + ["media"] * with_media
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.binary()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [t or b"" for t in batch.column(1).cast(pa.binary()).to_pylist()]
            for a, b in steps([len(t) for t in texts]):
                media = encode([padded(t) for t in texts[a:b]])
                rows = []
                for text, stored, (payload, feature) in zip(texts[a:b], media, read_media(media), strict=True):
                    rows.append((len(text), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(stored), hashlib.sha256(stored).hexdigest(), feature, stored)[: len(names)])
                columns = [pa.array(c, kinds[i]) for i, c in enumerate(zip(*rows, strict=True))]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), *columns], [id_col, *names])

    kind = df.schema[id_col].dataType.simpleString()
    schema = f"`{id_col}` {kind}, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string" + ", media binary" * with_media
    return df.select(id_col, text_col).mapInArrow(run, schema)


def read_thumbnails(df: DataFrame, id_col: str, media_col: str) -> DataFrame:
    """id, width, height, thumbnail (bytes, row by row), thumbnail_hash and error for a column of baseline JPEGs.

    Null media give nulls with error "null"; what is not a baseline JPEG gives nulls and the reason.
    """
    kind = df.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for data in batch.column(1):
                try:
                    if data.as_py() is None:
                        raise ValueError("null")
                    frames = parse(data.as_py())
                    image = np.concatenate(thumbnails(frames))
                    rows.append((frames[0].width, sum(f.height for f in frames), image.tobytes(), thumbnail_hash(image), None))
                except (ValueError, KeyError, IndexError, struct.error) as e:
                    rows.append((None, None, None, None, str(e) or type(e).__name__))
            columns = list(zip(*rows, strict=True)) or [[]] * 5
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, k) for c, k in zip(columns, (pa.int32(), pa.int32(), pa.binary(), pa.string(), pa.string()), strict=True))], [id_col, "width", "height", "thumbnail", "thumbnail_hash", "error"])

    return df.select(id_col, media_col).mapInArrow(run, f"`{id_col}` {kind}, width int, height int, thumbnail binary, thumbnail_hash string, error string")
