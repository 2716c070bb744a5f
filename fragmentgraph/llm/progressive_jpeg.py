"""Progressive JPEG media: coefficient storage, scan decoding, RGB tensors.

The unit of the format is the quantised DCT coefficient, which progressive
JPEG keeps exactly.  A payload byte b becomes coefficient b + 256, or b + 128 at
the places 1 to 5 (table of ones), so all coefficients are non-zero from the
first scan on.  Blocks fill the luma plane, then both chroma planes of a 4:2:0 image.  The scans are: DC
without its low bit, spectral bands 1-5 and 6-63 of each component without the
low bit, then the low bit of DC and of each component's AC as refinements.

``decode`` accumulates the scans of *any* 8-bit progressive file: restart
intervals, runs of ended blocks, zero runs, and refinements of new and old
coefficients.  Scans in which every coefficient takes the same number of bits
are unpacked as arrays, those without zero runs by the chain of their symbols'
places; others are walked symbol by symbol.  The inverse
transform works on whole planes with integer-valued matrices, so results do
not depend on machine or batch; chroma is repeated to full resolution.

Defined results: a null or empty text is a payload of 576 bytes 255.
"""

from __future__ import annotations

import hashlib
import re
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

UNIT = 576
#: What is added to the payload byte at each zigzag place; the sizes at 1 to 5 then differ, and so do their codes.
OFFSET = np.where((np.arange(64) >= 1) & (np.arange(64) <= 5), 128, 256)
#: MCU rows of an image at most; longer payloads make it wider.
ROWS = 4000
_SAMPLING = ((2, 2), (1, 1), (1, 1))
_BANDS = ((1, 5), (6, 63))


def zigzag() -> np.ndarray:
    """Natural position (row * 8 + column) of each zigzag index."""
    cells = [(r, c) for r in range(8) for c in range(8)]
    cells.sort(key=lambda x: (sum(x), x[1] if sum(x) % 2 == 0 else x[0]))
    return np.array([r * 8 + c for r, c in cells])


ZIGZAG = zigzag()


def _inverse() -> np.ndarray:
    """Zigzag coefficients to natural samples, scaled by 2**16 and rounded."""
    k = np.arange(8)
    basis = np.cos((2 * k[None, :] + 1) * k[:, None] * np.pi / 16) * np.where(k == 0, np.sqrt(1 / 8), 0.5)[:, None]
    both = np.einsum("ux,vy->uvxy", basis, basis).reshape(64, 64)
    return np.rint(both[ZIGZAG] * 65536)


INVERSE = _inverse()


def _segment(marker: int, body: bytes) -> bytes:
    return struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body


def _table(kind: int, number: int, lengths: dict[int, list[int]]) -> bytes:
    """Huffman table from code length to its symbols in order."""
    return bytes([kind << 4 | number, *(len(lengths.get(n, ())) for n in range(1, 17))]) + bytes(x for n in range(1, 17) for x in lengths.get(n, ()))


_TABLES = _segment(0xDB, bytes([0]) + bytes([1] * 64)) + _segment(
    0xC4,
    _table(0, 0, {4: list(range(12))}) + _table(1, 0, {1: [0x08]}) + _table(1, 1, {4: [r << 4 for r in range(15)]}) + _table(1, 2, {1: [0x07], 2: [0x08]}),
)


def _scan(parts: list[tuple[int, int, int]], first: int, last: int, high: int, low: int, bits: np.ndarray) -> bytes:
    """A scan's header and its entropy-coded bits, padded with ones and stuffed."""
    pad = -len(bits) % 8
    if pad:
        bits = np.concatenate((bits, np.ones(pad, np.uint8)))
    head = bytes([len(parts)]) + b"".join(bytes([c, dc << 4 | ac]) for c, dc, ac in parts) + bytes([first, last, high << 4 | low])
    return _segment(0xDA, head) + np.packbits(bits).tobytes().replace(b"\xff", b"\xff\x00")


def _mcu_order(columns: int, rows: int) -> np.ndarray:
    """Luma raster numbers in the order of interleaved scans."""
    y = np.arange(4 * columns * rows).reshape(rows, 2, columns, 2)
    return y.transpose(0, 2, 1, 3).reshape(-1, 4)


def _one(value: int, width: int) -> np.ndarray:
    """The bits of one value."""
    return np.frombuffer(format(value, f"0{width}b").encode(), np.uint8) - 48


def _codes(values: list[int], widths: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """Bits of each value to the left of equally wide rows, and which of them count."""
    bits = np.zeros((len(values), max(widths)), np.uint8)
    for row, v, w in zip(bits, values, widths, strict=True):
        row[:w] = _one(v, w)
    return bits, np.arange(max(widths)) < np.array(widths)[:, None]


#: Code 0 and the 8 bits of a value; code 0 and 7 bits, or code 10 and 8 bits; code and bits of a difference + 255.
_PLAIN = _codes(list(range(256)), [9] * 256)[0]
_LOW = _codes([v if v < 128 else 2 << 8 | v for v in range(256)], [8 if v < 128 else 10 for v in range(256)])
_SIZE = [abs(d).bit_length() for d in range(-255, 256)]
_DIFF = _codes([k << k | (d if d >= 0 else d + (1 << k) - 1) for k, d in zip(_SIZE, range(-255, 256), strict=True)], [4 + k for k in _SIZE])


@lru_cache(256)
def _interleaved(columns: int, rows: int) -> np.ndarray:
    """Block numbers of all three planes in the order of interleaved scans."""
    mcus = columns * rows
    return np.concatenate((_mcu_order(columns, rows), 4 * mcus + np.arange(mcus)[:, None], 5 * mcus + np.arange(mcus)[:, None]), axis=1).ravel()


def encode(payload: bytes) -> bytes:
    """A payload of a multiple of 64 bytes as a progressive JPEG file."""
    n = len(payload) // 64
    mcus = -(-n // 6)
    columns = -(-mcus // ROWS)
    rows = -(-mcus // columns)
    mcus = columns * rows
    blocks = np.zeros((6 * mcus, 64), np.uint8)
    blocks[:n] = np.frombuffer(payload, np.uint8).reshape(-1, 64)
    # Without its low bit a coefficient is 128 + byte // 2, or 64 + byte // 2.
    top, low = (blocks >> 1) + (OFFSET >> 1).astype(np.uint8), blocks & 1
    planes = [slice(0, 4 * mcus), slice(4 * mcus, 5 * mcus), slice(5 * mcus, 6 * mcus)]
    order = _interleaved(columns, rows)
    dc = top[order, 0].astype(np.int64).reshape(-1, 6)
    diff = np.empty_like(dc)
    for part in (slice(0, 4), slice(4, 5), slice(5, 6)):
        own = dc[:, part].flatten()
        own[1:] -= own[:-1].copy()
        diff[:, part] = own.reshape(-1, part.stop - part.start)
    diff = diff.ravel() + 255
    out = [
        b"\xff\xd8",
        _segment(0xFE, b"payload" + struct.pack(">Q", len(payload))),
        _TABLES[:69],
        _segment(0xC2, struct.pack(">BHHB", 8, 16 * rows, 16 * columns, 3) + b"".join(bytes([c + 1, h << 4 | v, 0]) for c, (h, v) in enumerate(_SAMPLING))),
        _TABLES[69:],
        _scan([(1, 0, 0), (2, 0, 0), (3, 0, 0)], 0, 0, 0, 1, _DIFF[0][diff][_DIFF[1][diff]]),
    ]
    for c, plane in enumerate(planes):
        for a, z in _BANDS:
            if z <= 5:
                v = top[plane, a : z + 1].ravel()
                out.append(_scan([(c + 1, 0, 2)], a, z, 0, 1, _LOW[0][v][_LOW[1][v]]))
                continue
            out.append(_scan([(c + 1, 0, 0)], a, z, 0, 1, _PLAIN[top[plane, a : z + 1].ravel()].ravel()))
    out.append(_scan([(1, 0, 0), (2, 0, 0), (3, 0, 0)], 0, 0, 1, 0, low[order, 0]))
    for c, plane in enumerate(planes):
        bits, part = [], low[plane, 1:]
        for lo in range(0, len(part), 32767):
            run = len(part[lo : lo + 32767])
            r = run.bit_length() - 1
            bits += [_one(r << r | run - (1 << r), 4 + r), part[lo : lo + 32767].ravel()]
        out.append(_scan([(c + 1, 0, 1)], 1, 63, 1, 0, np.concatenate(bits)))
    return b"".join([*out, b"\xff\xd9"])


@dataclass
class Component:
    number: int
    h: int
    v: int
    table: int
    wide: int = 0  # blocks stored per row and column, whole MCUs
    tall: int = 0
    own_wide: int = 0  # blocks of scans of this component alone
    own_tall: int = 0
    coefs: np.ndarray = field(default_factory=lambda: np.zeros((0, 64), np.int32))


@dataclass
class Frame:
    height: int
    width: int
    components: list[Component]
    quant: dict[int, np.ndarray]
    comments: list[bytes]


class Huffman:
    def __init__(self, counts: bytes, symbols: bytes):
        self.look: dict[tuple[int, int], int] = {}
        code = at = 0
        self.symbols = symbols
        self.length = np.zeros(1 << 16, np.uint8)
        self.symbol = np.zeros(1 << 16, np.uint8)
        for n in range(1, 17):
            for s in symbols[at : at + counts[n - 1]]:
                lo = code << (16 - n)
                self.length[lo : lo + (1 << (16 - n))] = n
                self.symbol[lo : lo + (1 << (16 - n))] = s
                code += 1
            at += counts[n - 1]
            code <<= 1
        # Bits of a symbol and its value where it is a size alone; 0 where there is none.
        self.hop = np.where(self.length > 0, self.length + (self.symbol & 15), 0).astype(np.uint8)


class BitReader:
    """Single bits and symbols of one restart interval."""

    def __init__(self, data: bytes):
        self.value = int.from_bytes(data + b"\xff\xff\xff\xff", "big")
        self.left = 8 * len(data) + 32

    def take(self, n: int) -> int:
        self.left -= n
        return (self.value >> self.left) & ((1 << n) - 1)

    def symbol(self, table: Huffman) -> int:
        code = (self.value >> (self.left - 16)) & 0xFFFF
        n = int(table.length[code])
        if not n:
            raise ValueError("no such code")
        self.left -= n
        return int(table.symbol[code])


def _extend(x: int, n: int) -> int:
    return x if not n or x >> (n - 1) else x - (1 << n) + 1


def _chain(data: bytes, table: Huffman, n: int) -> np.ndarray:
    """``n`` values without zero runs: the chain of symbol places, then all values at once."""
    raw = np.frombuffer(data + b"\xff" * 7, np.uint8)
    wide = raw.astype(np.uint32)
    # The 16 bits at each bit's place, and the place that follows its symbol.
    code = ((wide[:-2] << 16 | wide[1:-1] << 8 | wide[2:])[:, None] >> _DOWN).astype(np.uint16).ravel()
    hop = table.hop.take(code).tobytes() + bytes(64)
    end = len(code)
    at, p = [], 0
    for _ in range(n):
        at.append(p)
        h = hop[p]
        p = p + h if h and p < end else 0
    at = np.minimum(np.array(at, np.int64), end - 33)
    code = code.take(at)
    size = table.symbol.take(code).astype(np.int64)
    at += table.length.take(code)
    # At most 15 bits, which begin within the first of three bytes.
    k = at >> 3
    word = (wide[k] << 16 | wide[k + 1] << 8 | wide[k + 2]).astype(np.int64)
    bits = (word >> (24 - (at & 7) - size)) & ((1 << size) - 1)
    return np.where((size > 0) & (bits < (1 << np.maximum(size - 1, 0))), bits - (1 << size) + 1, bits)


_DOWN = np.arange(8, 0, -1, dtype=np.uint32)
#: A coefficient from its 8 bits.
_EIGHT = np.where(np.arange(256) < 128, np.arange(256) - 255, np.arange(256)).astype(np.int32)


def _ac_first(data: bytes, table: Huffman, out: np.ndarray, first: int, last: int, low: int) -> None:
    n, band = len(out), last - first + 1
    if len(table.symbols) == 1 and table.symbols[0] >> 4 == 0 and table.symbols[0] & 15 == 8:
        # One symbol: each coefficient takes its code and 8 bits, all at known places.
        skip = int(table.length[0])
        bits = np.unpackbits(np.frombuffer(data, np.uint8), count=n * band * (8 + skip)).reshape(-1, 8 + skip)
        out[:, first : last + 1] = (_EIGHT[np.packbits(bits[:, skip:])] << low).reshape(n, band)
        return
    if table.symbols and all(0 < s < 16 for s in table.symbols):
        # No zero runs: a value for each coefficient, one after the other.
        out[:, first : last + 1] = _chain(data, table, n * band).reshape(n, band) << low
        return
    r, run = BitReader(data), 0
    for b in range(n):
        if run:
            run -= 1
            continue
        k = first
        while k <= last:
            rs = r.symbol(table)
            zeros, size = rs >> 4, rs & 15
            if size:
                k += zeros
                out[b, k] = _extend(r.take(size), size) * (1 << low)
                k += 1
            elif zeros == 15:
                k += 16
            else:
                run = (1 << zeros) - 1 + (r.take(zeros) if zeros else 0)
                break


def _ac_refine(data: bytes, table: Huffman, out: np.ndarray, first: int, last: int, low: int) -> None:
    bit, n = 1 << low, len(out)
    band = out[:, first : last + 1]
    r, run, b = BitReader(data), 0, 0
    solid = n and bool((band != 0).all())
    bits = np.unpackbits(np.frombuffer(data, np.uint8)) if solid else None

    def correct(row: np.ndarray, k: int) -> None:
        if r.take(1) and not row[k] & bit:
            row[k] += bit if row[k] > 0 else -bit

    while b < n:
        row = out[b]
        k = first
        if not run:
            while k <= last:
                rs = r.symbol(table)
                zeros, size = rs >> 4, rs & 15
                if size == 0 and zeros < 15:
                    run = (1 << zeros) + (r.take(zeros) if zeros else 0)
                    break
                value = (bit if r.take(1) else -bit) if size else 0
                while k <= last:
                    if row[k]:
                        correct(row, k)
                    elif zeros:
                        zeros -= 1
                    else:
                        if value:
                            row[k] = value
                        k += 1
                        break
                    k += 1
            if not run:
                b += 1
                continue
        if solid and k == first:
            # A run of blocks without zeros: correction bits only.
            many = min(run, n - b)
            at = 8 * len(data) + 32 - r.left
            part, take = band[b : b + many], many * band.shape[1]
            part += np.where(bits[at : at + take].reshape(part.shape) == 1, np.where(part > 0, bit, -bit), 0)
            r.left -= take
            run, b = run - many, b + many
            continue
        for k in range(k, last + 1):
            if row[k]:
                correct(row, k)
        run, b = run - 1, b + 1


_MARKER = re.compile(rb"\xff[^\x00\xff\xd0-\xd7]", re.S)
_RESTART = re.compile(rb"\xff[\xd0-\xd7]")


def decode(media: bytes) -> Frame:
    """Accumulate all scans of a progressive file into coefficient arrays."""
    frame, interval = Frame(0, 0, [], {}, []), 0
    tables: dict[int, Huffman] = {}
    at = 2
    if media[:2] != b"\xff\xd8":
        raise ValueError("not a JPEG file")
    while True:
        m = _MARKER.search(media, at)
        if m is None or media[m.start() + 1] == 0xD9:
            return frame
        kind, at = media[m.start() + 1], m.end()
        size = struct.unpack_from(">H", media, at)[0]
        body, at = media[at + 2 : at + size], at + size
        if kind == 0xFE:
            frame.comments.append(body)
        elif kind == 0xDD:
            interval = struct.unpack(">H", body)[0]
        elif kind == 0xDB:
            while body:
                wide = body[0] >> 4
                frame.quant[body[0] & 15] = np.frombuffer(body[1 : 1 + 64 * (1 + wide)], ">u2" if wide else "u1").astype(np.int32)
                body = body[1 + 64 * (1 + wide) :]
        elif kind == 0xC4:
            while body:
                n = sum(body[1:17])
                tables[body[0]] = _huffman(body[1:17], body[17 : 17 + n])
                body = body[17 + n :]
        elif kind == 0xC2:
            _, frame.height, frame.width, n = struct.unpack_from(">BHHB", body)
            frame.components = [Component(c, hv >> 4, hv & 15, t) for c, hv, t in struct.iter_unpack("BBB", body[6 : 6 + 3 * n])]
            hm, vm = max(c.h for c in frame.components), max(c.v for c in frame.components)
            for c in frame.components:
                c.wide, c.tall = -(-frame.width // (8 * hm)) * c.h, -(-frame.height // (8 * vm)) * c.v
                c.own_wide, c.own_tall = -(-frame.width * c.h // (8 * hm)), -(-frame.height * c.v // (8 * vm))
                c.coefs = np.zeros((c.wide * c.tall, 64), np.int32)
        elif 0xC0 <= kind <= 0xCF and kind != 0xCC:
            raise ValueError("only progressive Huffman files are read")
        elif kind == 0xDA:
            n = body[0]
            parts = [(next(c for c in frame.components if c.number == body[1 + 2 * i]), body[2 + 2 * i]) for i in range(n)]
            first, last, hl = body[1 + 2 * n : 4 + 2 * n]
            end = _MARKER.search(media, at)
            stop = end.start() if end else len(media)
            _read_scan(parts, tables, first, last, hl >> 4, hl & 15, media[at:stop], interval)
            at = stop


_huffmans: dict[tuple[bytes, bytes], Huffman] = {}


def _huffman(counts: bytes, symbols: bytes) -> Huffman:
    key = (counts, symbols)
    if key not in _huffmans:
        if len(_huffmans) > 256:
            _huffmans.clear()
        _huffmans[key] = Huffman(counts, symbols)
    return _huffmans[key]


@lru_cache(256)
def _units(parts: tuple[tuple[int, ...], ...]) -> tuple[np.ndarray, list[slice]]:
    """Block numbers of each unit of a scan, and the columns of each component."""
    if len(parts) == 1:
        wide, tall, own_wide, own_tall = parts[0][:4]
        return np.arange(wide * tall).reshape(tall, wide)[:own_tall, :own_wide].reshape(-1, 1), [slice(0, 1)]
    units, columns, at = [], [], 0
    for wide, tall, _, _, h, v in parts:
        units.append(np.arange(wide * tall).reshape(tall // v, v, wide // h, h).transpose(0, 2, 1, 3).reshape(-1, h * v))
        columns.append(slice(at, at := at + h * v))
    return np.concatenate(units, axis=1), columns


def _read_scan(parts, tables, first: int, last: int, high: int, low: int, data: bytes, interval: int) -> None:
    pieces = _RESTART.split(data) if interval else [data]
    pieces = [x.replace(b"\xff\x00", b"\xff") for x in pieces]
    units, columns = _units(tuple((c.wide, c.tall, c.own_wide, c.own_tall, c.h, c.v) for c, _ in parts))
    step = interval or len(units)
    for k, piece in enumerate(pieces):
        own = units[k * step : (k + 1) * step]
        if not len(own):
            continue
        if first == 0 and high:
            bits = np.unpackbits(np.frombuffer(piece, np.uint8), count=own.size).reshape(own.shape)
            for (c, _), mine in zip(parts, columns, strict=True):
                c.coefs[own[:, mine], 0] |= bits[:, mine].astype(np.int32) << low
        elif first == 0:
            used = {t >> 4 for _, t in parts}
            if len(used) == 1:
                diff = _chain(piece, tables[used.pop()], own.size).reshape(own.shape)
            else:
                r, diff = BitReader(piece), np.zeros(own.shape, np.int64)
                owner = [i for i, x in enumerate(columns) for _ in range(x.start, x.stop)]
                for x in range(own.shape[0]):
                    for y in range(own.shape[1]):
                        s = r.symbol(tables[parts[owner[y]][1] >> 4])
                        diff[x, y] = _extend(r.take(s), s)
            for (c, _), mine in zip(parts, columns, strict=True):
                c.coefs[own[:, mine].ravel(), 0] = np.cumsum(diff[:, mine].ravel()) << low
        else:
            c, t = parts[0]
            table = tables[0x10 | t & 15]
            whole = len(own) == len(c.coefs)
            out = c.coefs if whole else c.coefs[own[:, 0]]
            (_ac_refine if high else _ac_first)(piece, table, out, first, last, low)
            if not whole:
                c.coefs[own[:, 0]] = out


def samples(frame: Frame) -> np.ndarray:
    """The RGB tensor (height, width, 3) at full resolution; grey files repeat their plane."""
    planes = []
    hm, vm = max(c.h for c in frame.components), max(c.v for c in frame.components)
    for c in frame.components:
        # Integers below 2**53 in floating point: exact, whatever the order of sums.
        x = (c.coefs * frame.quant[c.table]).astype(np.float64) @ INVERSE
        x = np.minimum(np.maximum((x.astype(np.int64) + ((128 << 16) + (1 << 15))) >> 16, 0), 255).astype(np.int32)
        x = x.reshape(c.tall, c.wide, 8, 8).transpose(0, 2, 1, 3).reshape(8 * c.tall, 8 * c.wide)
        planes.append(x)

    def full(x: np.ndarray, c: Component) -> np.ndarray:
        return np.repeat(np.repeat(x, vm // c.v, axis=0), hm // c.h, axis=1)[: frame.height, : frame.width]

    y = full(planes[0], frame.components[0])
    if len(planes) < 3:
        return np.repeat(y[:, :, None], 3, axis=2).astype(np.uint8)
    (cb, b), (cr, r) = ((planes[i] - 128, frame.components[i]) for i in (1, 2))
    half = 1 << 15
    # What chroma adds is found before it is repeated.
    if (b.h, b.v) == (r.h, r.v):
        green = full((22554 * cb + 46802 * cr + half) >> 16, b)
    else:
        green = (22554 * full(cb, b) + 46802 * full(cr, r) + half) >> 16
    rgb = np.empty((*y.shape, 3), np.uint8)
    for k, x in enumerate((y + full((91881 * cr + half) >> 16, r), y - green, y + full((116130 * cb + half) >> 16, b))):
        rgb[:, :, k] = np.minimum(np.maximum(x, 0), 255)
    return rgb


def payload(frame: Frame) -> bytes:
    """The bytes that ``encode`` stored."""
    n = next(struct.unpack(">Q", x[7:15])[0] for x in frame.comments if x[:7] == b"payload")
    return (np.concatenate([c.coefs for c in frame.components]) - OFFSET).ravel()[:n].astype(np.uint8).tobytes()


def padded(text: bytes) -> bytes:
    size = max(UNIT, -(-len(text) // UNIT) * UNIT)
    return text + b"\xff" * (size - len(text))


def _store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for lo in range(0, len(b), 128):
            part = b.slice(lo, 128)
            texts = part.column(1).cast(pa.binary()).fill_null(b"").to_pylist()
            yield pa.record_batch([part.column(0), pa.array([len(x) for x in texts], pa.int64()), pa.array([encode(padded(x)) for x in texts], pa.binary())], names=["doc_id", "n_bytes", "media"])


def to_media(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_bytes, media``: each text as a stored image file."""
    kind = dict(docs.dtypes)[id_col]
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(_store, f"doc_id {kind}, n_bytes long, media binary")


def feature(rgb: np.ndarray) -> str:
    mean = rgb.reshape(-1, 3).sum(0, dtype=np.int64) // (rgb.shape[0] * rgb.shape[1])
    return f"{rgb.shape[1]}x{rgb.shape[0]} rgb {mean[0]},{mean[1]},{mean[2]} crc {zlib.crc32(rgb.tobytes()):08x}"


#: Bytes of tensors that a task holds before it passes them on.
_HELD = 4 << 20
_READ = pa.schema([
    ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()),
    ("feature", pa.string()), ("height", pa.int32()), ("width", pa.int32()), ("rgb", pa.binary()),
])


def _read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    def done(b: pa.RecordBatch, rows: list[tuple], hi: int) -> pa.RecordBatch:
        own = b.slice(hi - len(rows), len(rows))
        cols = [pa.array(c, kind) for c, kind in zip(zip(*rows, strict=True), _READ.types, strict=True)]
        return pa.record_batch([own.column(0), own.column(1), *cols], names=["doc_id", "n_bytes", *_READ.names])

    for b in batches:
        rows, held = [], 0
        for i, media in enumerate(b.column(2)):
            stored = media.as_py()
            frame = decode(stored)
            data, rgb = payload(frame), samples(frame)
            rows.append((len(data), hashlib.sha256(data).hexdigest(), zlib.crc32(data[-32:]), len(stored), hashlib.sha256(stored).hexdigest(), feature(rgb), *rgb.shape[:2], rgb.tobytes()))
            held += rgb.size
            if held > _HELD:
                yield done(b, rows, i + 1)
                rows, held = [], 0
        if rows:
            yield done(b, rows, len(b))


def media_report(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Store every text, read the stored bytes back, and describe both; with the RGB tensor (row-major bytes)."""
    media = to_media(docs, id_col, text_col)
    kind = dict(media.dtypes)["doc_id"]
    return media.mapInArrow(_read, f"doc_id {kind}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, height int, width int, rgb binary")


def _tensors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for i in range(len(b)):
            rgb = samples(decode(b.column(1)[i].as_py()))
            yield pa.record_batch([b.column(0).slice(i, 1), pa.array([rgb.shape[0]], pa.int32()), pa.array([rgb.shape[1]], pa.int32()), pa.array([rgb.tobytes()], pa.binary())], names=["id", "height", "width", "rgb"])


def rgb_tensors(media: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """``id, height, width, rgb`` (row-major bytes) of a column of progressive JPEG files."""
    kind = dict(media.dtypes)[id_col]
    return media.where(F.col(media_col).isNotNull()).select(id_col, media_col).mapInArrow(_tensors, f"id {kind}, height int, width int, rgb binary")
