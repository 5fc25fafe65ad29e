"""Media columns: progressive JPEG, read scan by scan into coefficient arrays.

``read_many`` takes any progressive Huffman JPEGs of 8-bit samples: scans with spectral selection and successive
approximation are accumulated into one coefficient array a component (restart intervals, zero and end-of-band runs
and corrections included), dequantised, inverse-transformed by one matrix product in numpy, chroma planes are
upsampled to full resolution, and the RGB tensors come out. Pictures with the same scans are read together, all their
restart intervals in lockstep (``scans``); ``read_serially`` reads one, bit by bit, and is what tests hold it against.

``encode_many`` stores payloads of bytes losslessly in the format's own unit, the coefficient: 384 bytes make
the six blocks of a 4:2:0 unit (four of luma, one of either chroma plane at half its height and width), quantised
by ones. The more frequent a byte is in prose, the smaller the value that it stands for; a blank is zero. Scans: all
DC but their last bit; two AC bands of each component but for their last bit; then the last bits of DC and of each
component's AC; a restart after every fourth unit. ``tensors`` gives the full-resolution RGB tensors as columns.

Defined results: a null text is the empty one (192 blanks); equal texts give equal media; texts up to the 2 GB
that Spark allows a value fit; a damaged or other kind of file raises ``ValueError``; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import re
import struct
import zlib
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame

from . import common, scans

UNIT = 192
SIX = 384  # bytes of a unit of six blocks
COLUMNS, MOST = 256, 4095  # units in a row, usually and at most
#: fixed value: the zigzag order of an 8 by 8 block follows its antidiagonals, turning at each
ZIGZAG = np.array(sorted(range(64), key=lambda k: (k // 8 + k % 8, k // 8 if (k // 8 + k % 8) % 2 else k % 8)))
BANDS = ((1, 5), (6, 63))
RESTART = 4
#: fixed value: bytes that are frequent in prose, most frequent first; the others follow in their order
_FREQUENT = b" etaoinsrhldcumfpgwybvkxjqz.,\nETAOINSRHLDCUMFPGWYBVKXJQZ"
_RANKED = np.array([*_FREQUENT, *sorted(set(range(256)) - set(_FREQUENT))])
#: the value of each byte: 0, 1, -1, 2, -2, ... by rank; and the byte of each value from -127 on
VALUE = np.empty(256, np.int16)
VALUE[_RANKED] = [(r + 1) // 2 if r % 2 else -(r // 2) for r in range(256)]
BYTE = np.empty(256, np.uint8)
BYTE[VALUE + 127] = np.arange(256)


def _basis() -> np.ndarray:
    """(coefficient in zigzag order, pixel) weights of the inverse transform."""
    x = np.arange(8)
    c = np.cos((2 * x[None, :] + 1) * x[:, None] * np.pi / 16) * np.where(x[:, None] == 0, np.sqrt(0.125), 0.5)
    return np.einsum("ux,vy->uvxy", c, c).reshape(64, 64)[ZIGZAG].astype(np.float32)


BASIS = _basis()


# -- writing


def _segment(marker: int, body: bytes) -> bytes:
    return struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body


def _scan_head(components: bytes, start: int, end: int, high: int, low: int) -> bytes:
    ids = b"".join(bytes([c, 0]) for c in components)
    return _segment(0xDA, bytes([len(components)]) + ids + bytes([start, end, high << 4 | low]))


def _table(kind: int, lengths: tuple[int, ...], symbols: tuple[int, ...]) -> bytes:
    return bytes([kind, *lengths, *symbols])


_TABLES = _segment(0xC4, _table(0x00, scans.DC_LENGTHS, scans.DC_SYMBOLS) + _table(0x10, scans.AC_LENGTHS, scans.AC_SYMBOLS))


def _shape(n_bytes: int) -> tuple[int, int]:
    """Rows and columns of units."""
    if not n_bytes or n_bytes % UNIT:
        raise ValueError("a payload is a positive multiple of 192 bytes")
    n = -(-n_bytes // SIX)
    cols = min(n, MOST, max(COLUMNS, -(-n // MOST)))
    if -(-n // cols) > MOST:
        raise ValueError("a picture holds 6.4 GB at most")
    return -(-n // cols), cols


def _intervals(counts: np.ndarray) -> tuple[np.ndarray, int, np.ndarray]:
    """Each unit's restart interval over all pictures, how many there are, and each interval's picture."""
    many = -(-counts // RESTART)
    base = np.cumsum(many) - many
    unit = np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)
    return np.repeat(base, counts) + unit // RESTART, int(many.sum()), np.repeat(np.arange(len(counts)), many)


def encode_many(payloads: list[bytes]) -> list[bytes]:
    """A progressive JPEG for each payload (a positive multiple of UNIT bytes): its coefficients are the payload."""
    shapes = [_shape(len(p)) for p in payloads]
    if not shapes:
        return []
    counts = np.array([r * c for r, c in shapes])
    data = b"".join(x for p, n in zip(payloads, counts.tolist(), strict=True) for x in (p, b" " * (SIX * n - len(p))))
    units = VALUE[np.frombuffer(data, np.uint8)].reshape(-1, 6, 64)
    luma, at = np.empty((4 * len(units), 64), np.int16), 0
    for rows, cols in shapes:
        n = rows * cols
        luma[4 * at : 4 * (at + n)] = units[at : at + n, :4].reshape(rows, cols, 2, 2, 64).transpose(0, 2, 1, 3, 4).reshape(-1, 64)
        at += n
    parts = [luma, units[:, 4], units[:, 5]]
    unit_seg, n_seg, pictures = _intervals(counts)
    block_seg = [_intervals(4 * counts), (unit_seg, n_seg, pictures), (unit_seg, n_seg, pictures)]
    dc, dc_seg = units[:, :, 0].ravel(), np.repeat(unit_seg, 6)
    chain = np.tile([0, 0, 0, 0, 1, 2], len(units))
    made = [(_scan_head(b"\1\2\3", 0, 0, 0, 1), scans.write_dc_first((dc >> 1).astype(np.int64), chain, dc_seg, n_seg, pictures))]
    for a, b in BANDS:
        for k, part in enumerate(parts):
            band = part[:, a : b + 1]
            made.append((_scan_head(bytes([k + 1]), a, b, 0, 1), scans.write_ac_first(np.sign(band) * (np.abs(band) >> 1), *block_seg[k])))
    made.append((_scan_head(b"\1\2\3", 0, 0, 1, 0), scans.write_dc_later(dc & 1, dc_seg, n_seg, pictures)))
    for k, part in enumerate(parts):
        made.append((_scan_head(bytes([k + 1]), 1, 63, 1, 0), scans.write_ac_later(part[:, 1:], *block_seg[k])))
    out = []
    for k, ((rows, cols), p) in enumerate(zip(shapes, payloads, strict=True)):
        head = [b"\xff\xd8", _segment(0xE0, b"JFIF\0\1\1\0\0\1\0\1\0\0"), _segment(0xFE, b"payload %d" % len(p)), _segment(0xDB, b"\0" + b"\1" * 64)]
        head.append(_segment(0xC2, struct.pack(">BHHB", 8, 16 * rows, 16 * cols, 3) + b"".join(bytes([c, h, 0]) for c, h in ((1, 0x22), (2, 0x11), (3, 0x11)))))
        head += [_TABLES, _segment(0xDD, struct.pack(">H", RESTART))]
        out.append(b"".join([*head, *(x for h, coded in made for x in (h, coded[k])), b"\xff\xd9"]))
    return out


def encode(payload: bytes) -> bytes:
    return encode_many([payload])[0]


def payload_of(image: Image) -> bytes:
    """The bytes that ``encode`` stored."""
    luma, *chroma = (c.blocks for c in image.components)
    rows, cols = chroma[0].shape[:2]
    units = np.empty((rows * cols, 6, 64), np.int16)
    units[:, :4] = luma.reshape(rows, 2, cols, 2, 64).transpose(0, 2, 1, 3, 4).reshape(-1, 4, 64)
    for k, c in enumerate(chroma, 4):
        units[:, k] = c.reshape(-1, 64)
    if len(units) and (units.min() < -127 or units.max() > 128):
        raise ValueError("no payload is stored in this picture")
    return BYTE[units + 127].tobytes()[: image.payload]


# -- reading


@dataclass
class Component:
    ident: int
    h: int
    v: int
    quant: int
    wide: int = 0  # blocks of the component itself
    high: int = 0
    blocks: np.ndarray = field(default_factory=lambda: np.empty(0))  # (rows, columns, 64), whole units


@dataclass
class Image:
    width: int = 0
    height: int = 0
    components: list[Component] = field(default_factory=list)
    quants: dict[int, np.ndarray] = field(default_factory=dict)
    payload: int = 0


class Codes:
    """One Huffman table."""

    def __init__(self, sizes: bytes, symbols: bytes):
        self.key = bytes(sizes) + bytes(symbols)
        self.of: dict[tuple[int, int], int] = {}
        code = k = 0
        for n, many in enumerate(sizes, 1):
            for _ in range(many):
                self.of[n, code] = symbols[k]
                code, k = code + 1, k + 1
            code <<= 1
        self.lookup = scans.lookup(self.of)


@lru_cache(64)
def _codes(sizes: bytes, symbols: bytes) -> Codes:
    return Codes(sizes, symbols)


class Bits:
    """Bits of one entropy-coded segment, without stuffing."""

    def __init__(self, data: bytes):
        self.bits = np.unpackbits(np.frombuffer(data, np.uint8)).tolist()
        self.at = 0

    def take(self, n: int) -> int:
        if self.at + n > len(self.bits):
            raise ValueError("a scan ends early")
        out = 0
        for b in self.bits[self.at : self.at + n]:
            out = out << 1 | b
        self.at += n
        return out

    def symbol(self, codes: Codes) -> int:
        code = 0
        for n in range(1, 17):
            code = code << 1 | self.take(1)
            if (n, code) in codes.of:
                return codes.of[n, code]
        raise ValueError("no such code")


def _signed(bits: int, size: int) -> int:
    return bits if size == 0 or bits >> (size - 1) else bits - (1 << size) + 1


_MARKER = re.compile(rb"\xff[^\x00\xd0-\xd7\xff]")
_RESTART = re.compile(rb"\xff[\xd0-\xd7]")


@dataclass
class Scan:
    """A scan's head and its entropy-coded segments, without stuffing."""

    components: list[int]
    tables: list[tuple[int, int]]
    start: int
    end: int
    high: int
    low: int
    restart: int
    codes: dict[int, Codes]
    parts: list[bytes]

    @property
    def key(self) -> tuple:
        used = [d if self.start == 0 else 16 | a for d, a in self.tables] if not (self.start == 0 and self.high) else []
        if any(t not in self.codes for t in used):
            raise ValueError("a table is missing")
        return tuple(self.components), self.start, self.end, self.high, self.low, tuple(self.codes[t].key for t in used)


def parse(data: bytes) -> tuple[Image, list[Scan]]:
    """A progressive JPEG's frame and scans."""
    if data[:2] != b"\xff\xd8":
        raise ValueError("no JPEG")
    image, found, codes, restart, at = Image(), [], {}, 0, 2
    while True:
        if at + 2 > len(data) or data[at] != 0xFF:
            raise ValueError("a marker is missing")
        marker = data[at + 1]
        if marker == 0xD9:
            return image, found
        if marker == 0xFF:
            at += 1
            continue
        if at + 4 > len(data):
            raise ValueError("a segment ends early")
        size = struct.unpack_from(">H", data, at + 2)[0]
        body, at = data[at + 4 : at + 2 + size], at + 2 + size
        if marker == 0xDB:
            while body:
                wide = body[0] >> 4
                n = 64 * (1 + wide)
                image.quants[body[0] & 15] = np.frombuffer(body[1 : 1 + n], ">u2" if wide else np.uint8).astype(np.float32)
                body = body[1 + n :]
        elif marker == 0xC4:
            codes = dict(codes)
            while body:
                n = sum(body[1:17])
                codes[body[0]] = _codes(body[1:17], body[17 : 17 + n])
                body = body[17 + n :]
        elif marker == 0xDD:
            restart = struct.unpack(">H", body)[0]
        elif marker == 0xFE and body.startswith(b"payload "):
            image.payload = int(body[8:])
        elif marker == 0xC2:
            _frame(image, body)
        elif 0xC0 <= marker <= 0xCF and marker != 0xC8 and marker != 0xCC:
            raise ValueError("not a progressive Huffman JPEG")
        elif marker == 0xDA:
            ends = _MARKER.search(data, at)
            if not ends:
                raise ValueError("a scan has no end")
            end = ends.start()
            parts = _RESTART.split(data[at:end]) if restart else [data[at:end]]
            found.append(_scan(image, body, restart, codes, [p.replace(b"\xff\0", b"\xff") if b"\xff" in p else p for p in parts]))
            at = end


def _scan(image: Image, body: bytes, restart: int, codes: dict[int, Codes], parts: list[bytes]) -> Scan:
    n = body[0]
    idents = [c.ident for c in image.components]
    if any(body[1 + 2 * k] not in idents for k in range(n)):
        raise ValueError("a scan of an unknown component")
    comps = [idents.index(body[1 + 2 * k]) for k in range(n)]
    tables = [(body[2 + 2 * k] >> 4, body[2 + 2 * k] & 15) for k in range(n)]
    return Scan(comps, tables, body[1 + 2 * n], body[2 + 2 * n], body[3 + 2 * n] >> 4, body[3 + 2 * n] & 15, restart, codes, parts)


def read(data: bytes) -> Image:
    """Accumulates all scans of a progressive JPEG."""
    return read_many([data])[0]


def read_many(datas: list[bytes]) -> list[Image]:
    """Accumulates all scans of progressive JPEGs; those with the same scans together."""
    parsed = [parse(d) for d in datas]
    groups: dict[tuple, list[tuple[Image, list[Scan]]]] = {}
    for image, found in parsed:
        key = tuple((c.h, c.v) for c in image.components), tuple(s.key for s in found)
        groups.setdefault(key, []).append((image, found))
    for (_, keys), members in groups.items():
        _read_group([i for i, _ in members], [f for _, f in members], len(keys))
    return [i for i, _ in parsed]


def _read_group(images: list[Image], found: list[list[Scan]], n_scans: int) -> None:
    sizes = [[c.blocks.shape[0] * c.blocks.shape[1] for c in i.components] for i in images]
    coef = np.zeros((sum(map(sum, sizes)), 64), np.int16)
    at, base = 0, []
    for image, own in zip(images, sizes, strict=True):
        base.append([])
        for c, n in zip(image.components, own, strict=True):
            c.blocks = coef[at : at + n].reshape(c.blocks.shape)
            base[-1].append(at)
            at += n
    for k in range(n_scans):
        first = found[0][k]
        targets, of, sizes_of, parts = [], [], [], []
        for image, own, starts in zip(images, found, base, strict=True):
            places, which, each = _places(image, own[k].components)
            step = (own[k].restart or len(places) // each) * each
            if len(own[k].parts) != -(-len(places) // step):
                raise ValueError("a scan has too many or too few restart intervals")
            targets.append(places + np.array(starts)[which])
            of.append(which)
            sizes_of.append(np.minimum(step, len(places) - np.arange(0, len(places), step)))
            parts += own[k].parts
        bounds = np.concatenate([[0], np.cumsum(np.concatenate(sizes_of))])
        seg = scans.Segments(parts, np.concatenate(targets), bounds)
        if first.start == 0 and first.high:
            scans.dc_later(coef, seg, first.low)
        elif first.start == 0:
            tables = np.concatenate([first.codes[d].lookup for d, _ in first.tables])
            order = np.zeros(max(first.components) + 1, np.int64)
            order[first.components] = np.arange(len(first.components))
            scans.dc_first(coef, seg, order[np.concatenate(of)], tables, first.low)
        else:
            table = first.codes[16 | first.tables[0][1]].lookup
            (scans.ac_later if first.high else scans.ac_first)(coef, seg, table, first.start, first.end, first.low)


def _places(image: Image, components: list[int]) -> tuple[np.ndarray, np.ndarray, int]:
    """The blocks that a scan covers, in its order: numbers within their component, the component, blocks a unit."""
    if len(components) == 1:
        c = image.components[components[0]]
        return *_grid(c.high, c.wide, c.blocks.shape[1], components[0]), 1
    h, v = (max(getattr(c, x) for c in image.components) for x in "hv")
    shapes = tuple((k, image.components[k].h, image.components[k].v, image.components[k].blocks.shape[1]) for k in components)
    return _interleaved(-(-image.height // (8 * v)), -(-image.width // (8 * h)), shapes)


@lru_cache(512)
def _grid(high: int, wide: int, cols: int, component: int) -> tuple[np.ndarray, np.ndarray]:
    at = (np.arange(high)[:, None] * cols + np.arange(wide)).ravel()
    return at, np.full(len(at), component)


@lru_cache(512)
def _interleaved(rows: int, cols: int, shapes: tuple) -> tuple[np.ndarray, np.ndarray, int]:
    at, of = [], []
    for k, h, v, wide in shapes:
        y = np.arange(rows)[:, None, None, None] * v + np.arange(v)[None, None, :, None]
        x = np.arange(cols)[None, :, None, None] * h + np.arange(h)[None, None, None, :]
        at.append((y * wide + x).reshape(rows * cols, -1))
        of.append(np.full(at[-1].shape[1], k))
    each = sum(x.shape[1] for x in at)
    return np.concatenate(at, axis=1).ravel(), np.tile(np.concatenate(of), rows * cols), each


def read_serially(data: bytes) -> Image:
    """The same as ``read``, a symbol after the other."""
    image, found = parse(data)
    for scan in found:
        comps = [image.components[k] for k in scan.components]
        single = len(comps) == 1
        h, v = (max(getattr(c, x) for c in image.components) for x in "hv")
        shape = (comps[0].high, comps[0].wide) if single else (-(-image.height // (8 * v)), -(-image.width // (8 * h)))
        total = shape[0] * shape[1]
        for k, part in enumerate(scan.parts):
            units = range(k * scan.restart, min(total, (k + 1) * scan.restart)) if scan.restart else range(total)
            _serial(comps, scan.codes, scan.tables, Bits(part), units, shape, single, scan.start, scan.end, scan.high, scan.low)
    return image


def _frame(image: Image, body: bytes) -> None:
    bits, image.height, image.width, n = struct.unpack_from(">BHHB", body)
    if bits != 8 or not image.width or not image.height or n not in (1, 3):
        raise ValueError("only gray and colour images of 8 bits")
    image.components = [Component(body[6 + 3 * k], body[7 + 3 * k] >> 4, body[7 + 3 * k] & 15, body[8 + 3 * k]) for k in range(n)]
    h, v = (max(getattr(c, x) for c in image.components) for x in "hv")
    for c in image.components:
        c.wide, c.high = -(-(-(-image.width * c.h // h)) // 8), -(-(-(-image.height * c.v // v)) // 8)
        c.blocks = np.zeros((-(-image.height // (8 * v)) * c.v, -(-image.width // (8 * h)) * c.h, 64), np.int16)


def _serial(comps, codes, tables, bits: Bits, units: range, shape, single: bool, start, end, high, low) -> None:
    """One restart interval, a symbol after the other."""
    before, run = [0] * len(comps), 0
    for unit in units:
        y, x = divmod(unit, shape[1])
        for k, c in enumerate(comps):
            for v in range(1 if single else c.v):
                for h in range(1 if single else c.h):
                    block = c.blocks[y if single else y * c.v + v, x if single else x * c.h + h]
                    if start:
                        run = (_refine if high else _extend)(block, codes[16 | tables[k][1]], bits, run, start, end, low)
                    elif high:
                        block[0] |= bits.take(1) << low
                    else:
                        size = bits.symbol(codes[tables[k][0]])
                        before[k] += _signed(bits.take(size), size)
                        block[0] = before[k] << low


def _extend(block, codes: Codes, bits: Bits, run: int, start: int, end: int, low: int) -> int:
    """First scan of a band; returns how many more blocks the end-of-band run covers."""
    if run:
        return run - 1
    k = start
    while k <= end:
        skip, size = divmod(bits.symbol(codes), 16)
        if size:
            k += skip
            block[k] = _signed(bits.take(size), size) * (1 << low)
            k += 1
        elif skip == 15:
            k += 16
        else:
            return (1 << skip) + bits.take(skip) - 1
    return 0


def _refine(block, codes: Codes, bits: Bits, run: int, start: int, end: int, low: int) -> int:
    """Later scan of a band: one more bit of what is known, and new values of one unit."""
    step, k = 1 << low, start

    def correct(at: int) -> None:
        if bits.take(1):
            block[at] += step if block[at] > 0 else -step

    while k <= end and not run:
        skip, size = divmod(bits.symbol(codes), 16)
        new = 0
        if size:
            new = step if bits.take(1) else -step
        elif skip < 15:
            run = (1 << skip) + bits.take(skip)
            break
        while k <= end:
            if block[k]:
                correct(k)
            elif skip:
                skip -= 1
            else:
                if new:
                    block[k] = new
                k += 1
                break
            k += 1
    if run:
        for at in range(k, end + 1):
            if block[at]:
                correct(at)
        run -= 1
    return run


# -- pixels


def rgb(image: Image) -> np.ndarray:
    """The full-resolution tensor (height, width, 3) of bytes."""
    h, v = (max(getattr(c, x) for c in image.components) for x in "hv")
    planes = []
    for c in image.components:
        rows, cols = c.blocks.shape[:2]
        pixels = c.blocks.reshape(-1, 64).astype(np.float32) @ (image.quants[c.quant][:, None] * BASIS)
        plane = pixels.reshape(rows, cols, 8, 8).transpose(0, 2, 1, 3).reshape(rows * 8, cols * 8)
        if (c.v, c.h) != (v, h):
            plane = plane[(np.arange(image.height) * c.v // v)[:, None], np.arange(image.width) * c.h // h]
        plane = plane[: image.height, : image.width] + np.float32(128)
        planes.append(np.clip(np.rint(plane, out=plane), 0, 255, out=plane))
    if len(planes) == 1:
        return np.repeat(planes[0].astype(np.uint8)[:, :, None], 3, axis=2)
    y, cb, cr = planes
    cb -= 128
    cr -= 128
    out = np.empty((*y.shape, 3), np.float32)
    out[:, :, 0] = y + 1.402 * cr
    out[:, :, 1] = y - 0.344136 * cb - 0.714136 * cr
    out[:, :, 2] = y + 1.772 * cb
    return np.clip(np.rint(out, out=out), 0, 255, out=out).astype(np.uint8)


def feature(pixels: np.ndarray) -> str:
    """Channel means in hundredths, and which of 64 fields are brighter than the mean, as hex."""
    h, w = pixels.shape[:2]
    sums = pixels.reshape(-1, 3).sum(axis=0, dtype=np.int64)
    green = pixels[:, :, 1]
    fields = np.add.reduceat(np.add.reduceat(green, np.arange(8) * h // 8, axis=0, dtype=np.int64), np.arange(8) * w // 8, axis=1, dtype=np.int64)
    bits = fields * 64 > int(sums[1])
    return ":".join(str(int(s) * 100 // (h * w)) for s in sums) + ":" + np.packbits(bits).tobytes().hex()


# -- columns


def padded(text: str | None) -> bytes:
    data = (text or "").encode()
    return data + b" " * (-len(data) % UNIT if data else UNIT)


def store(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes and media (the stored form) of every row."""
    return common.by_rows(common.texts(docs), "doc_id long, n_bytes long, media binary", lambda ids, ts: [(i, len((t or "").encode()), m) for i, t, m in zip(ids, ts, encode_many([padded(t) for t in ts]), strict=True)])


def tensors(media: DataFrame, column: str = "media") -> DataFrame:
    """height, width and rgb (row by row, three bytes a pixel) of a column of progressive JPEGs; nulls stay null."""

    def rows(datas):
        out, images = [], iter(read_many([d for d in datas if d is not None]))
        for data in datas:
            pixels = rgb(next(images)) if data is not None else None
            out.append((None, None, None) if pixels is None else (*pixels.shape[:2], pixels.tobytes()))
        return out

    return common.by_rows(media.select(column), "height int, width int, rgb binary", rows, 64)


def read_back(media: DataFrame) -> DataFrame:
    """What the stored bytes hold: payload and media sizes and digests, the picture's feature, and its tensor's size and check sum."""

    def rows(ids, sizes, datas):
        out = []
        for i, n, data, image in zip(ids, sizes, datas, read_many(datas), strict=True):
            payload, pixels = payload_of(image), rgb(image)
            out.append((i, n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(data), hashlib.sha256(data).hexdigest(), feature(pixels), *pixels.shape[:2], zlib.crc32(pixels)))
        return out

    return common.by_rows(media.select("doc_id", "n_bytes", "media"), "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, height int, width int, rgb_crc32 long", rows, 2048)
