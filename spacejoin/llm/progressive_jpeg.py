"""Media columns: bytes kept in progressive JPEG files, and pictures read back from them.

The unit of a JPEG file that survives exactly is the quantised coefficient. A
payload is cut into blocks of 48 bytes; byte b becomes coefficient 256 + b at
zigzag positions 1 to 48 of an 8x8 block. 576 bytes fill two 16x16 units of a
picture with half-resolution chroma (8 luma, 2 + 2 chroma blocks). The file is
progressive: spectral bands 1-24 and 25-48, each sent with its lowest bit held
back (a first scan) and then refined by that bit, after two scans for the DC.

Reading accumulates scan after scan into coefficient arrays, by what each header
says: a first scan of a spectral band puts its values, shifted by the bits held
back, and a refinement adds the next bit. Where the symbols of a scan all have one
size, as here, the blocks of all files of a batch with the same scans are unpacked at
once, and every code bit is checked. Any other progressive Huffman file (eight
bits, one to four components), and one that fails that check, is read bit by bit.
An inverse transform in exact integer arithmetic, chroma upsampling and colour
conversion then give full-resolution RGB tensors.

The media column is written as a table (``media_table``) and features are computed
from what is read back (``decoded``).

Defined results: null and empty texts have a payload of 576 bytes of 255. Texts of
any length are stored whole, and equal texts give equal files. Rows are stored one
by one, so repeated and null ids change nothing; an empty table gives no rows.
Extra columns are ignored.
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
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import Scratch
from .wordhash import ragged, string_buffers

UNIT, PER_BLOCK, BAND = 576, 48, 24
REFINE_BYTES = 4  # of a block's band: an end-of-band code and 24 bits
SAMPLING = ((2, 2), (1, 1), (1, 1))
BANDS = ((1, 24), (25, 48))


def zigzag_order() -> np.ndarray:
    """Row-major index of each zigzag position of an 8x8 block."""
    cells = sorted(((r, c) for r in range(8) for c in range(8)), key=lambda x: (sum(x), x[0] if sum(x) % 2 else x[1]))
    return np.array([8 * r + c for r, c in cells])


ZIGZAG = zigzag_order()


# --- writing -----------------------------------------------------------------


def _segment(marker: int, body: bytes) -> bytes:
    return struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body


def _table(kind: int, number: int, code_lengths: list[int], values: list[int]) -> bytes:
    return _segment(0xC4, bytes([kind << 4 | number, *code_lengths, *values]))


@lru_cache(maxsize=256)
def _scan_header(components: tuple[int, ...], first: int, last: int, high: int, low: int) -> bytes:
    body = bytes([len(components)])
    for c in components:
        body += bytes([c, 0])
    return _segment(0xDA, body + bytes([first, last, high << 4 | low]))


_ONE_BIT = [1] + [0] * 15
_EIGHT_BIT = [0] * 7 + [1] + [0] * 8
_TABLES = _table(0, 0, _ONE_BIT, [0]) + _table(1, 0, _ONE_BIT, [0x08])
_REFINE_TABLE = _table(1, 0, _EIGHT_BIT, [0x00])
_QUANT = b"".join(_segment(0xDB, bytes([n, *[1] * 64])) for n in (0, 1))
_HEAD = b"\xff\xd8" + _segment(0xE0, b"JFIF\x00\x01\x01\x00\x00\x01\x00\x01\x00\x00") + _QUANT


def grid(units: int) -> tuple[int, int]:
    """(columns, rows) of 16x16 units for a payload of ``units`` * 576 bytes."""
    total = 2 * units
    columns = -(-total // 4000)
    return columns, -(-total // columns)


def _frame(columns: int, rows: int, payload: int) -> bytes:
    body = struct.pack(">BHHB", 8, rows * 16, columns * 16, 3)
    for c, (h, v) in enumerate(SAMPLING, 1):
        body += bytes([c, h << 4 | v, min(c - 1, 1)])
    return _segment(0xFE, b"payload %d" % payload) + _segment(0xC2, body)


def _pad_bits(n_bits: int) -> bytes:
    """n zero bits, the last byte filled up with ones."""
    full, rest = divmod(n_bits, 8)
    return bytes(full) + (bytes([(1 << (8 - rest)) - 1]) if rest else b"")


def _stuff(rows: np.ndarray) -> tuple[bytes, np.ndarray]:
    """Rows of coded bytes with a zero behind each 255: (all bytes, offset of each row)."""
    flat = rows.reshape(-1)
    hits = np.flatnonzero(flat == 255)
    ends = np.arange(len(rows) + 1) * rows.shape[1]
    return np.insert(flat, hits + 1, 0).tobytes() if len(hits) else flat.tobytes(), ends + np.searchsorted(hits, ends)


def block_counts(columns: int, rows: int) -> list[int]:
    return [columns * rows * h * v for h, v in SAMPLING]


def write_files(payloads: list[bytes]) -> list[bytes]:
    """One progressive file per payload (each a positive multiple of 576 bytes)."""
    shapes = [grid(len(p) // UNIT) for p in payloads]
    counts = [block_counts(*s) for s in shapes]
    padded = [p.ljust(sum(c) * PER_BLOCK, b"\0") for p, c in zip(payloads, counts, strict=True)]
    values = np.frombuffer(b"".join(padded), np.uint8).reshape(-1, 2, BAND)
    parts = []
    for band in range(2):
        v = values[:, band]
        bits = np.zeros((len(v), BAND, 9), np.uint8)
        bits[:, :, 1:] = np.unpackbits((128 + (v >> 1))[:, :, None], axis=2)
        refine = np.zeros((len(v), REFINE_BYTES), np.uint8)
        refine[:, 1:] = np.packbits(v & 1, axis=1)
        parts.append((_stuff(np.packbits(bits.reshape(len(v), -1), axis=1)), _stuff(refine)))
    out, block = [], 0
    for (columns, rows), count, payload in zip(shapes, counts, payloads, strict=True):
        cuts = np.concatenate([[block], block + np.cumsum(count)]).tolist()
        block = cuts[-1]
        pieces = [_HEAD, _frame(columns, rows, len(payload)), _TABLES]
        pieces += [_scan_header((1, 2, 3), 0, 0, 0, 1), _pad_bits(sum(count))]
        pieces += [_scan_header((1, 2, 3), 0, 0, 1, 0), _pad_bits(sum(count))]
        for step, (high, low) in enumerate(((0, 1), (1, 0))):
            if step:
                pieces.append(_REFINE_TABLE)
            for band, (first, last) in enumerate(BANDS):
                data, at = parts[band][step]
                for c in range(3):
                    pieces.append(_scan_header((c + 1,), first, last, high, low))
                    pieces.append(data[at[cuts[c]] : at[cuts[c + 1]]])
        out.append(b"".join([*pieces, b"\xff\xd9"]))
    return out


# --- reading -------------------------------------------------------------------


@dataclass
class Component:
    number: int
    h: int
    v: int
    quant: int
    columns: int = 0  # blocks, without padding to whole units
    rows: int = 0
    stride: int = 0  # blocks in a row, with padding
    height: int = 0

    def own_blocks(self) -> np.ndarray:
        """Indices of the blocks a scan of this component alone covers."""
        return (np.arange(self.rows)[:, None] * self.stride + np.arange(self.columns)).reshape(-1)


@dataclass
class Scan:
    components: list[int]
    tables: list[tuple[int, int]]
    first: int
    last: int
    high: int
    low: int
    restart: int
    huffman: dict[tuple[int, int], tuple[bytes, bytes]]
    data: bytes


@dataclass
class Picture:
    width: int = 0
    height: int = 0
    components: list[Component] = field(default_factory=list)
    quant: dict[int, np.ndarray] = field(default_factory=dict)
    scans: list[Scan] = field(default_factory=list)
    comment: bytes = b""


_NEXT_MARKER = re.compile(rb"\xff[\x01-\xcf\xd8-\xfe]")


def parse(data: bytes) -> Picture:
    """Segments of a progressive file."""
    if data[:2] != b"\xff\xd8":
        raise ValueError("no start of image")
    out, at, restart = Picture(), 2, 0
    huffman: dict[tuple[int, int], tuple[bytes, bytes]] = {}
    while at < len(data):
        marker = data[at + 1]
        if marker == 0xFF:
            at += 1
            continue
        if marker == 0xD9:
            return out
        size = data[at + 2] << 8 | data[at + 3]
        body = data[at + 4 : at + 2 + size]
        at += 2 + size
        if marker == 0xDB:
            while body:
                wide = body[0] >> 4
                n = 128 if wide else 64
                out.quant[body[0] & 15] = np.frombuffer(body[1 : 1 + n], ">u2" if wide else np.uint8).astype(np.int64)
                body = body[1 + n :]
        elif marker == 0xC4:
            while body:
                n = sum(body[1:17])
                huffman[body[0] >> 4, body[0] & 15] = (body[1:17], body[17 : 17 + n])
                body = body[17 + n :]
        elif marker == 0xC2:
            if body[0] != 8:
                raise ValueError("only eight bits a sample")
            out.height, out.width = struct.unpack(">HH", body[1:5])
            out.components = [
                Component(body[6 + 3 * i], body[7 + 3 * i] >> 4, body[7 + 3 * i] & 15, body[8 + 3 * i]) for i in range(body[5])
            ]
            top_h, top_v = max(c.h for c in out.components), max(c.v for c in out.components)
            wide, tall = -(-out.width // (8 * top_h)), -(-out.height // (8 * top_v))
            for c in out.components:
                c.columns = -(-(-(-out.width * c.h // top_h)) // 8)
                c.rows = -(-(-(-out.height * c.v // top_v)) // 8)
                c.stride, c.height = wide * c.h, tall * c.v
        elif marker in (0xC0, 0xC1, *range(0xC3, 0xC4), *range(0xC5, 0xC8), *range(0xC9, 0xD0)):
            raise ValueError("not a progressive Huffman file")
        elif marker == 0xDD:
            restart = body[0] << 8 | body[1]
        elif marker == 0xFE:
            out.comment = body
        elif marker == 0xDA:
            n = body[0]
            end = _NEXT_MARKER.search(data, at).start()
            numbers = [c.number for c in out.components]
            out.scans.append(
                Scan(
                    [numbers.index(body[1 + 2 * i]) for i in range(n)],
                    [(body[2 + 2 * i] >> 4, body[2 + 2 * i] & 15) for i in range(n)],
                    body[1 + 2 * n],
                    body[2 + 2 * n],
                    body[3 + 2 * n] >> 4,
                    body[3 + 2 * n] & 15,
                    restart,
                    dict(huffman),
                    data[at:end],
                )
            )
            at = end
    return out


class _Bits:
    def __init__(self, data: bytes):
        self.value, self.left = int.from_bytes(data, "big"), 8 * len(data)

    def take(self, n: int) -> int:
        self.left -= n
        if self.left < 0:
            return 0 if self.left + n <= 0 else (self.value << -self.left) & ((1 << n) - 1)
        return (self.value >> self.left) & ((1 << n) - 1)


def _codes(table: tuple[bytes, bytes]) -> dict[tuple[int, int], int]:
    out, code, at = {}, 0, 0
    for bits, n in enumerate(table[0], 1):
        for _ in range(n):
            out[bits, code] = table[1][at]
            code, at = code + 1, at + 1
        code <<= 1
    return out


def _symbol(bits: _Bits, codes: dict[tuple[int, int], int]) -> int:
    code = 0
    for n in range(1, 17):
        code = code << 1 | bits.take(1)
        if (n, code) in codes:
            return codes[n, code]
    raise ValueError("no such code")


def _extend(value: int, n: int) -> int:
    return value if n == 0 or value >> (n - 1) else value - (1 << n) + 1


class GeneralReader:
    """Applies any progressive scan to coefficient arrays, symbol by symbol."""

    def __init__(self, picture: Picture):
        self.picture = picture
        self.coefs = [np.zeros((c.stride * c.height, 64), np.int32) for c in picture.components]

    def apply(self, scan: Scan) -> None:
        chunks = [x for x in _restart_chunks(scan.data)]
        order = self._order(scan)
        step = scan.restart or len(order)
        for i, at in enumerate(range(0, len(order), step)):
            self._run(scan, order[at : at + step], _Bits(chunks[i].replace(b"\xff\x00", b"\xff")))

    def _order(self, scan: Scan) -> list[list[tuple[int, int, int]]]:
        """Units of (place in the scan, component, block)."""
        p = self.picture
        if len(scan.components) == 1:
            c = scan.components[0]
            return [[(0, c, int(b))] for b in p.components[c].own_blocks()]
        first = p.components[0]
        wide, tall = first.stride // first.h, first.height // first.v
        out = []
        for y in range(tall):
            for x in range(wide):
                out.append(
                    [
                        (i, c, (y * p.components[c].v + v) * p.components[c].stride + x * p.components[c].h + h)
                        for i, c in enumerate(scan.components)
                        for v in range(p.components[c].v)
                        for h in range(p.components[c].h)
                    ]
                )
        return out

    def _run(self, scan: Scan, units: list, bits: _Bits) -> None:
        codes = [
            (_codes(scan.huffman[0, dc]) if (0, dc) in scan.huffman else {}, _codes(scan.huffman[1, ac]) if (1, ac) in scan.huffman else {})
            for dc, ac in scan.tables
        ]
        before, self._run_left = [0] * len(scan.components), 0
        for unit in units:
            for i, c, b in unit:
                block = self.coefs[c][b]
                if scan.first == 0:
                    if scan.high:
                        block[0] |= bits.take(1) << scan.low
                    else:
                        n = _symbol(bits, codes[i][0])
                        before[i] += _extend(bits.take(n), n) if n else 0
                        block[0] = before[i] << scan.low
                elif scan.high:
                    self._refine(scan, block, bits, codes[i][1])
                else:
                    self._first(scan, block, bits, codes[i][1])

    def _first(self, scan: Scan, block: np.ndarray, bits: _Bits, codes: dict) -> None:
        if self._run_left:
            self._run_left -= 1
            return
        k = scan.first
        while k <= scan.last:
            run, size = divmod(_symbol(bits, codes), 16)
            if size == 0:
                if run < 15:
                    self._run_left = (1 << run) - 1 + (bits.take(run) if run else 0)
                    return
                k += 16
                continue
            k += run
            block[k] = _extend(bits.take(size), size) * (1 << scan.low)
            k += 1

    def _refine(self, scan: Scan, block: np.ndarray, bits: _Bits, codes: dict) -> None:
        bit, k = 1 << scan.low, scan.first

        def correct(at: int) -> None:
            if bits.take(1) and not abs(int(block[at])) & bit:
                block[at] += bit if block[at] > 0 else -bit

        if self._run_left == 0:
            while k <= scan.last:
                run, size = divmod(_symbol(bits, codes), 16)
                new = 0
                if size:
                    new = bit if bits.take(1) else -bit
                elif run < 15:
                    self._run_left = (1 << run) + (bits.take(run) if run else 0)
                    break
                while k <= scan.last:
                    if block[k]:
                        correct(k)
                    elif run == 0:
                        if new:
                            block[k] = new
                        k += 1
                        break
                    else:
                        run -= 1
                    k += 1
        if self._run_left:
            for at in range(k, scan.last + 1):
                if block[at]:
                    correct(at)
            self._run_left -= 1


def _restart_chunks(data: bytes) -> Iterator[bytes]:
    at = start = 0
    while (at := data.find(b"\xff", at)) >= 0 and at + 1 < len(data):
        if 0xD0 <= data[at + 1] <= 0xD7:
            yield data[start:at]
            start = at + 2
        at += 2
    yield data[start:]


def read_general(data: bytes) -> tuple[Picture, list[np.ndarray]]:
    picture = parse(data)
    reader = GeneralReader(picture)
    for scan in picture.scans:
        reader.apply(scan)
    return picture, reader.coefs


def _kind(p: Picture, s: Scan) -> str | None:
    """How a scan's blocks can be unpacked at once: "dc" (zeros), "first" or "refine"; None if they can't."""
    if s.restart:
        return None
    if s.last == 0:
        plain = s.high or all(s.huffman.get((0, t[0])) == (bytes(_ONE_BIT), b"\x00") for t in s.tables)
        return "dc" if plain and len(s.components) == len(p.components) else None
    table = s.huffman.get((1, s.tables[0][1]))
    if len(s.components) != 1 or (s.last - s.first + 1) % 8:
        return None
    if s.high == 0:
        return "first" if table == (bytes(_ONE_BIT), b"\x08") else None
    return "refine" if table == (bytes(_EIGHT_BIT), b"\x00") and s.high == s.low + 1 else None


def _script(p: Picture) -> tuple | None:
    """Sampling and scans of a file whose blocks can be unpacked at once."""
    scans = tuple((_kind(p, s), tuple(s.components), s.first, s.last, s.low) for s in p.scans)
    whole = all(c.columns == c.stride and c.rows == c.height for c in p.components)
    return (tuple((c.h, c.v) for c in p.components), scans) if whole and all(x[0] for x in scans) else None


def _accumulate(pictures: list[Picture]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(coefficients of all blocks of files with one script, whether each block's code bits were right, offsets of the files)."""
    counts = np.array([[c.stride * c.height for c in p.components] for p in pictures])
    ends = np.concatenate([[0], np.cumsum(counts.sum(axis=1))])
    starts = ends[:-1, None] + np.cumsum(counts, axis=1) - counts
    coefs, good = np.zeros((ends[-1], 64), np.int32), np.ones(ends[-1], bool)
    for k, scan in enumerate(pictures[0].scans):
        raw = [p.scans[k].data.replace(b"\xff\x00", b"\xff") for p in pictures]
        kind, width = _kind(pictures[0], scan), scan.last - scan.first + 1
        if kind == "dc":
            for n, x in enumerate(raw):
                good[ends[n] : ends[n + 1]] &= x == _pad_bits(int(ends[n + 1] - ends[n]))
            continue
        c = scan.components[0]
        size = width * 9 // 8 if kind == "first" else 1 + width // 8
        for n, x in enumerate(raw):
            if len(x) != counts[n, c] * size:
                good[ends[n] : ends[n + 1]] = False
                raw[n] = bytes(counts[n, c] * size)
        rows = ragged(starts[:, c], counts[:, c])
        coded = np.frombuffer(b"".join(raw), np.uint8).reshape(-1, size)
        if kind == "first":
            bits = np.unpackbits(coded, axis=1).reshape(-1, width, 9)
            good[rows] &= ~bits[:, :, 0].any(axis=1) & bits[:, :, 1].all(axis=1)
            coefs[rows, scan.first : scan.last + 1] = np.packbits(bits[:, :, 1:], axis=2)[:, :, 0].astype(np.int32) << scan.low
        else:
            good[rows] &= coded[:, 0] == 0
            coefs[rows, scan.first : scan.last + 1] |= np.unpackbits(coded[:, 1:], axis=1).astype(np.int32) << scan.low
    return coefs, good, ends


def read_files(files: list[bytes]) -> list[tuple[Picture, np.ndarray]]:
    """(picture, coefficients of all blocks: component after component, zigzag positions) of each file."""
    pictures = [parse(f) for f in files]
    out: list = [None] * len(files)
    alike: dict[tuple, list[int]] = {}
    for i, p in enumerate(pictures):
        script = _script(p)
        if script is not None:
            alike.setdefault(script, []).append(i)
    for mine in alike.values():
        coefs, good, ends = _accumulate([pictures[i] for i in mine])
        for n, i in enumerate(mine):
            if good[ends[n] : ends[n + 1]].all():
                out[i] = (pictures[i], coefs[ends[n] : ends[n + 1]])
    for i, found in enumerate(out):
        if found is None:
            out[i] = (pictures[i], np.concatenate(read_general(files[i])[1]))
    return out


def payload_of(picture: Picture, coefs: np.ndarray) -> bytes:
    """The payload kept in the coefficients."""
    n = int(picture.comment.split()[-1])
    return (coefs[:, 1 : PER_BLOCK + 1] - 256).astype(np.uint8).tobytes()[:n]


# --- pictures --------------------------------------------------------------------

_SCALE = 11


def _basis() -> np.ndarray:
    """Rows: zigzag positions; columns: samples of a block; integers scaled by 2**11."""
    k, x = np.arange(8)[:, None], np.arange(8)[None, :]
    cosine = np.where(k == 0, np.sqrt(0.5), 1.0) * np.cos((2 * x + 1) * k * np.pi / 16) / 2
    flat = np.einsum("ux,vy->uvxy", cosine, cosine).reshape(64, 64)
    return np.rint(flat[ZIGZAG] * (1 << _SCALE))


_BASIS = _basis()


def samples(coefs: np.ndarray, quant: np.ndarray) -> np.ndarray:
    """Inverse transform of blocks to 0..255.

    All terms are integers, so sums below 2**24 in float32 (2**53 in float64) are
    exact in any order and equal files give equal pictures.
    """
    used = np.flatnonzero(coefs.any(axis=0))
    scaled = coefs[:, used] * quant[None, used]
    small = len(used) * int(np.abs(scaled).max(initial=0)) * (1 << (_SCALE - 2)) < 1 << 24
    kind = np.float32 if small else np.float64
    whole = scaled.astype(kind) @ _BASIS[used].astype(kind)
    level = (whole.astype(np.int32 if small else np.int64) + ((128 << _SCALE) + (1 << (_SCALE - 1)))) >> _SCALE
    return np.clip(level, 0, 255).astype(np.uint8)


def block_samples(picture: Picture, coefs: np.ndarray) -> np.ndarray:
    """Samples of all blocks of a picture, component after component."""
    out, at = [], 0
    for c in picture.components:
        n = c.stride * c.height
        out.append(samples(coefs[at : at + n], picture.quant[c.quant]))
        at += n
    return np.concatenate(out)


def rgb(picture: Picture, blocks: np.ndarray) -> np.ndarray:
    """(height, width, 3) bytes at full resolution, from the samples of all blocks."""
    planes, at = [], 0
    top_h, top_v = max(c.h for c in picture.components), max(c.v for c in picture.components)
    spread = []
    for c in picture.components:
        n = c.stride * c.height
        plane = blocks[at : at + n].reshape(c.height, c.stride, 8, 8).swapaxes(1, 2).reshape(c.height * 8, c.stride * 8)
        at += n
        planes.append(plane.astype(np.int16))
        spread.append((top_v // c.v, top_h // c.h))

    def full(plane: np.ndarray, factors: tuple[int, int]) -> np.ndarray:
        v, h = factors
        if v > 1:
            plane = plane.repeat(v, axis=0)
        return (plane.repeat(h, axis=1) if h > 1 else plane)[: picture.height, : picture.width]

    y = full(planes[0], spread[0])
    out = np.empty((*y.shape, 3), np.uint8)
    if len(planes) == 1:
        out[:] = y[:, :, None]
        return out
    # the colour terms are rounded at chroma resolution, which equals rounding after upsampling
    cb, cr, half = planes[1].astype(np.int32) - 128, planes[2].astype(np.int32) - 128, 1 << 15
    if spread[1] == spread[2]:
        green = full(((half - 22554 * cb - 46802 * cr) >> 16).astype(np.int16), spread[1])
    else:
        cb_full, cr_full = full(cb, spread[1]), full(cr, spread[2])
        green = ((half - 22554 * cb_full - 46802 * cr_full) >> 16).astype(np.int16)
    red = full(((91881 * cr + half) >> 16).astype(np.int16), spread[2])
    blue = full(((116130 * cb + half) >> 16).astype(np.int16), spread[1])
    for k, term in enumerate((red, green, blue)):
        out[:, :, k] = np.clip(y + term, 0, 255)
    return out


def feature(pixels: np.ndarray) -> str:
    """Size, sum of each colour, checksum of the tensor: exact integers."""
    flat = np.ascontiguousarray(pixels)
    rows = flat.sum(axis=0, dtype=np.uint32).reshape(-1, 3).sum(axis=0, dtype=np.int64)
    return f"{pixels.shape[1]}x{pixels.shape[0]}:" + ",".join(str(int(x)) for x in rows) + f":{zlib.crc32(flat):08x}"


# --- columns -----------------------------------------------------------------------


def payload(text: bytes) -> bytes:
    """The text's bytes, filled up with 255 to a positive multiple of 576."""
    return text + b"\xff" * (max(1, -(-len(text) // UNIT)) * UNIT - len(text))


def _groups(_: object, offs: np.ndarray, size: int = 1 << 19) -> Iterator[tuple[int, int]]:
    first, n = 0, len(offs) - 1
    while first < n:
        last = max(first + 1, int(np.searchsorted(offs, offs[first] + size, side="right")) - 1)
        last = min(last, n, first + 1000)
        yield first, last
        first = last


def _file_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(id, text) in, (id, bytes of the text, file) out."""
    for batch in batches:
        data, offs = string_buffers(batch.column(1))
        raw = data.tobytes()
        for a, b in _groups(data, offs):
            texts = [raw[offs[i] : offs[i + 1]] for i in range(a, b)]
            distinct = list(dict.fromkeys(texts))
            files = dict(zip(distinct, write_files([payload(t) for t in distinct]), strict=True))
            columns = [batch.column(0).slice(a, b - a), pa.array([len(t) for t in texts], pa.int64()), pa.array([files[t] for t in texts], pa.binary())]
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "n_bytes", "media"])


def _decode_batches(batches: Iterator[pa.RecordBatch], pixels_too: bool) -> Iterator[pa.RecordBatch]:
    """(id, bytes of the text, file) in, what the file gives back out."""
    for batch in batches:
        sizes = np.concatenate([[0], np.cumsum(pc.binary_length(batch.column(2)).to_numpy(zero_copy_only=False), dtype=np.int64)])
        for a, b in _groups(None, sizes):
            files = batch.column(2).slice(a, b - a).to_pylist()
            distinct = list(dict.fromkeys(files))
            known = {}
            read = read_files(distinct)
            whole = np.ones(64, np.int64)
            if all((q == whole).all() for picture, _ in read for q in picture.quant.values()):  # one transform for all of them
                flat, ends = samples(np.concatenate([c for _, c in read]), whole), np.cumsum([0, *(len(c) for _, c in read)])
                blocks = [flat[i:j] for i, j in zip(ends[:-1], ends[1:], strict=True)]
            else:
                blocks = [block_samples(picture, coefs) for picture, coefs in read]
            for file, (picture, coefs), block in zip(distinct, read, blocks, strict=True):
                back = payload_of(picture, coefs)
                pixels = rgb(picture, block)
                known[file] = (
                    len(back),
                    hashlib.sha256(back).hexdigest(),
                    zlib.crc32(back[-32:]),
                    len(file),
                    hashlib.sha256(file).hexdigest(),
                    feature(pixels),
                    *((pixels.tobytes(), pixels.shape[1], pixels.shape[0]) if pixels_too else ()),
                )
            columns = list(zip(*(known[f] for f in files), strict=True))
            types = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            types += [pa.binary(), pa.int32(), pa.int32()] if pixels_too else []
            names = ["payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
            names += ["rgb", "width", "height"] if pixels_too else []
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).slice(a, b - a), batch.column(1).slice(a, b - a), *(pa.array(c, t) for c, t in zip(columns, types, strict=True))],
                names=["doc_id", "n_bytes", *names],
            )


_DIGEST = (
    "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, "
    "media_sha256 string, feature string"
)


def media_table(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, media (a file): the column to store. Narrow."""
    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(_file_batches, "doc_id long, n_bytes long, media binary")


def decoded(media: DataFrame, pixels: bool = False) -> DataFrame:
    """Digests and feature of stored files; with ``pixels`` also ``rgb`` (height x width x 3 bytes), ``width``, ``height``. Narrow."""
    schema = _DIGEST + (", rgb binary, width int, height int" if pixels else "")
    return media.select("doc_id", "n_bytes", "media").mapInArrow(lambda it: _decode_batches(it, pixels), schema)


def media_digests(docs: DataFrame) -> DataFrame:
    """The media column is stored, read back and decoded: one row per document."""
    spark = docs.sparkSession
    tmp, out = Scratch(spark, "media"), Scratch(spark, "media-digests")
    result = out.save(decoded(tmp.save(media_table(docs), "files", compression="zstd")), "result")
    tmp.drop()
    return result
