"""Progressive JPEG: scans are accumulated into coefficient arrays, inverse-transformed, and given out as RGB tensors.

The decoder reads any 8-bit progressive (or sequential Huffman) JPEG of one or three components: DC and AC scans, first
ones and refinements, end-of-band runs, restart intervals and subsampled chroma. Where a scan is regular (one block a
restart interval, a single code in the table, an end-of-band run over many blocks) whole arrays of bits are read at once.

A payload of bytes is stored losslessly with quantised coefficients as the unit: 64 bytes are the 64 coefficients of a
block in zigzag order, six blocks are a unit of 4:2:0 colour (four of luma, one each of the two chromas), and a byte b
is the coefficient b for b >= 128 and b - 255 below, so that all AC magnitudes have eight bits. The DC and AC scans send
all but the lowest bit, two refinement scans a component send that. The length of the payload stands in a comment.

Defined results: an empty payload gives an image of one unit with length 0; payloads over MAX_UNITS units become several
images, one after another; malformed data raises JpegError.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np

#: An image is one row of units, so its width stays below 65,536 pixels and an end-of-band run below 32,768 blocks.
MAX_UNITS = 2048
UNIT_BLOCKS = 6


class JpegError(ValueError):
    pass


@lru_cache(1)
def zigzag() -> np.ndarray:
    """Position in the 8 x 8 block (row * 8 + column) of each coefficient, in order of diagonals of alternating direction."""
    cells = sorted(((r, c) for r in range(8) for c in range(8)), key=lambda rc: (sum(rc), rc[0] if sum(rc) % 2 else rc[1]))
    return np.array([r * 8 + c for r, c in cells])


@lru_cache(1)
def cosines() -> np.ndarray:
    u, x = np.arange(8)[:, None], np.arange(8)[None, :]
    return (np.where(u == 0, np.sqrt(1 / 8), 0.5) * np.cos((2 * x + 1) * u * np.pi / 16)).astype(np.float32)


def inverse_transform(coefficients: np.ndarray, quant: np.ndarray) -> np.ndarray:
    """(n, 64) coefficients in zigzag order -> (n, 8, 8) samples 0..255."""
    n = len(coefficients)
    plain = np.zeros((n, 64), np.float32)
    plain[:, zigzag()] = coefficients * quant.astype(np.float32)
    c = cosines()
    half = (plain.reshape(n * 8, 8) @ c).reshape(n, 8, 8).transpose(0, 2, 1)
    out = (half.reshape(n * 8, 8) @ c).reshape(n, 8, 8).transpose(0, 2, 1)
    return np.clip(np.rint(out + 128), 0, 255).astype(np.uint8)


# ---- Huffman tables and bits


class Table:
    """Canonical codes from the counts of each length and the symbols in order."""

    def __init__(self, counts: list[int], symbols: list[int]):
        self.counts, self.symbols = counts, symbols
        self.codes: dict[int, tuple[int, int]] = {}
        self.by_code: dict[tuple[int, int], int] = {}
        code = at = 0
        for length, n in enumerate(counts, 1):
            for _ in range(n):
                self.codes[symbols[at]] = (code, length)
                self.by_code[length, code] = symbols[at]
                code, at = code + 1, at + 1
            code <<= 1

    @classmethod
    def of(cls, lengths: dict[int, int]) -> "Table":
        order = sorted(lengths, key=lambda s: (lengths[s], s))
        return cls([sum(v == n for v in lengths.values()) for n in range(1, 17)], order)


class Bits:
    """Reads one entropy-coded segment (already without stuffed zeros)."""

    def __init__(self, data: bytes):
        self.data, self.at = data, 0
        self._bits = None

    @property
    def bits(self) -> np.ndarray:
        if self._bits is None:
            self._bits = np.unpackbits(np.frombuffer(self.data, np.uint8))
        return self._bits

    def octets(self, n: int) -> np.ndarray:
        """n whole bytes, if reading has not begun."""
        if self.at or n > len(self.data):
            raise JpegError("scan ends early")
        self.at = 8 * n
        return np.frombuffer(self.data, np.uint8, n)

    def take(self, n: int) -> int:
        if self.at + n > len(self.bits):
            raise JpegError("scan ends early")
        v = 0
        for b in self.bits[self.at : self.at + n].tolist():
            v = v << 1 | b
        self.at += n
        return v

    def many(self, n: int) -> np.ndarray:
        if self.at + n > len(self.bits):
            raise JpegError("scan ends early")
        self.at += n
        return self.bits[self.at - n : self.at]

    def symbol(self, table: Table) -> int:
        code = 0
        for length in range(1, 17):
            code = code << 1 | self.take(1)
            if (s := table.by_code.get((length, code))) is not None:
                return s
        raise JpegError("no such code")

    def signed(self, size: int) -> int:
        if not size:
            return 0
        v = self.take(size)
        return v if v >> (size - 1) else v - (1 << size) + 1


# ---- decoding


@dataclass
class Component:
    ident: int
    h: int
    v: int
    quant_id: int
    wide: int = 0  # blocks that the picture needs
    high: int = 0
    coefficients: np.ndarray = None  # (rows, columns, 64), padded to whole units


@dataclass
class Image:
    width: int = 0
    height: int = 0
    components: list[Component] = field(default_factory=list)
    quant: dict[int, np.ndarray] = field(default_factory=dict)
    comment: bytes = b""
    scans: int = 0

    def rgb(self) -> np.ndarray:
        """(height, width, 3) tensor; chroma is repeated to full resolution."""
        planes = []
        hm, vm = max(c.h for c in self.components), max(c.v for c in self.components)
        for c in self.components:
            rows, cols = c.coefficients.shape[:2]
            s = inverse_transform(c.coefficients.reshape(-1, 64), self.quant[c.quant_id]).reshape(rows, cols, 8, 8)
            plane = s.transpose(0, 2, 1, 3).reshape(rows * 8, cols * 8)
            plane = plane.repeat(vm // c.v, axis=0).repeat(hm // c.h, axis=1)
            planes.append(plane[: self.height, : self.width])
        if len(planes) == 1:
            return np.stack(planes * 3, axis=2)
        y = planes[0].astype(np.float32)
        cb, cr = (p.astype(np.float32) - 128 for p in planes[1:])
        rgb = np.empty((*y.shape, 3), np.uint8)
        # fixed values: luma and chroma to RGB
        for i, plane in enumerate((y + 1.402 * cr, y - 0.344136 * cb - 0.714136 * cr, y + 1.772 * cb)):
            np.clip(np.rint(plane, out=plane), 0, 255, out=plane)
            rgb[..., i] = plane
        return rgb


def _segments(data: bytes) -> list[bytes]:
    return [x.replace(b"\xff\x00", b"\xff") for x in re.split(b"\xff[\xd0-\xd7]", data)]


def decode(data: bytes, start: int = 0) -> tuple[Image, int]:
    """(image, where it ends). Reads from start on, which must be a start-of-image marker."""
    if data[start : start + 2] != b"\xff\xd8":
        raise JpegError("no start of image")
    at, image, tables, interval = start + 2, Image(), {}, 0
    while True:
        if at + 2 > len(data) or data[at] != 0xFF:
            raise JpegError("no marker")
        kind, at = data[at + 1], at + 2
        if kind == 0xD9:
            return image, at
        size = int.from_bytes(data[at : at + 2], "big")
        body, at = data[at + 2 : at + size], at + size
        if kind == 0xDB:
            while body:
                wide = 2 if body[0] >> 4 else 1
                image.quant[body[0] & 15] = np.frombuffer(body[1 : 1 + 64 * wide], ">u2" if wide == 2 else np.uint8).astype(np.int64)
                body = body[1 + 64 * wide :]
        elif kind == 0xC4:
            while body:
                counts = list(body[1:17])
                tables[body[0]] = Table(counts, list(body[17 : 17 + sum(counts)]))
                body = body[17 + sum(counts) :]
        elif kind == 0xDD:
            interval = int.from_bytes(body, "big")
        elif kind == 0xFE:
            image.comment = body
        elif kind in (0xC0, 0xC1, 0xC2):
            _frame(image, body)
        elif kind == 0xDA:
            stop = at
            while True:  # up to the next marker that is neither a stuffed zero nor a restart
                stop = data.find(b"\xff", stop)
                if stop < 0 or stop + 1 >= len(data):
                    raise JpegError("scan without end")
                if data[stop + 1] and not 0xD0 <= data[stop + 1] <= 0xD7:
                    break
                stop += 2
            _scan(image, body, _segments(data[at:stop]), tables, interval)
            at = stop
        elif kind in (0xC3, *range(0xC5, 0xC8), *range(0xC9, 0xCC), *range(0xCD, 0xD0)):
            raise JpegError("unsupported kind of frame")


def _frame(image: Image, body: bytes) -> None:
    if body[0] != 8:
        raise JpegError("only 8-bit samples")
    image.height, image.width = int.from_bytes(body[1:3], "big"), int.from_bytes(body[3:5], "big")
    for i in range(body[5]):
        ident, hv, q = body[6 + 3 * i : 9 + 3 * i]
        image.components.append(Component(ident, hv >> 4, hv & 15, q))
    hm, vm = max(c.h for c in image.components), max(c.v for c in image.components)
    cols, rows = -(-image.width // (8 * hm)), -(-image.height // (8 * vm))
    for c in image.components:
        c.wide = -(-(-(-image.width * c.h // hm)) // 8)
        c.high = -(-(-(-image.height * c.v // vm)) // 8)
        c.coefficients = np.zeros((rows * c.v, cols * c.h, 64), np.int32)


def _scan(image: Image, body: bytes, segments: list[bytes], tables: dict, interval: int) -> None:
    image.scans += 1
    n = body[0]
    by = {c.ident: c for c in image.components}
    comps = [(by[body[1 + 2 * i]], body[2 + 2 * i] >> 4, body[2 + 2 * i] & 15) for i in range(n)]
    first, last, high, low = body[1 + 2 * n], body[2 + 2 * n], body[3 + 2 * n] >> 4, body[3 + 2 * n] & 15
    if n > 1:
        hm, vm = max(c.h for c in image.components), max(c.v for c in image.components)
        cols, rows = -(-image.width // (8 * hm)), -(-image.height // (8 * vm))
        units = [[(k, r * c.v + y, q * c.h + x) for k, (c, _, _) in enumerate(comps) for y in range(c.v) for x in range(c.h)] for r in range(rows) for q in range(cols)]
    else:
        c = comps[0][0]
        if first == 0 and last == 0 and high == 0 and interval == 1 and len(segments) == c.wide * c.high:
            return _dc_alone(c, segments, tables[comps[0][1]], low)
        view = c.coefficients[: c.high, : c.wide]
        flat = view.reshape(-1, 64)  # in place unless the unit's padding lies between
        step = interval or len(flat)
        for i, seg in enumerate(segments):
            part = flat[i * step : (i + 1) * step]
            if first == 0 and last == 0:
                _dc(part, Bits(seg), tables.get(comps[0][1]), high, low)
            elif first == 0:
                _sequential(part, Bits(seg), tables[comps[0][1]], tables[16 + comps[0][2]])
            elif high == 0:
                _ac_first(part, Bits(seg), tables[16 + comps[0][2]], first, last, low)
            else:
                _ac_refine(part, Bits(seg), tables[16 + comps[0][2]], first, last, low)
        if not np.shares_memory(flat, view):
            view[...] = flat.reshape(view.shape)
        return None
    step = interval or len(units)
    for i, seg in enumerate(segments):
        bits, before = Bits(seg), [0] * n
        for unit in units[i * step : (i + 1) * step]:
            for k, y, x in unit:
                c, dc, ac = comps[k]
                block = c.coefficients[y, x]
                if high:
                    block[0] |= bits.take(1) << low
                    continue
                before[k] += bits.signed(bits.symbol(tables[dc]))
                block[0] = before[k] << low
                if last:
                    _ac_block(block, bits, tables[16 + ac])
    return None


def _dc_alone(c: Component, segments: list[bytes], table: Table, low: int) -> None:
    """A DC scan with a restart after each block: equal segments hold equal values, so each kind is read once."""
    known = {s: _dc_value(s, tuple(table.counts), tuple(table.symbols)) << low for s in set(segments)}
    c.coefficients[: c.high, : c.wide, 0] = np.array([known[s] for s in segments], np.int32).reshape(c.high, c.wide)


@lru_cache(65_536)
def _dc_value(segment: bytes, counts: tuple, symbols: tuple) -> int:
    bits = Bits(segment)
    return bits.signed(bits.symbol(Table(list(counts), list(symbols))))


def _dc(blocks: np.ndarray, bits: Bits, table: Table, high: int, low: int) -> None:
    if high:
        blocks[:, 0] |= bits.many(len(blocks)).astype(np.int32) << low
        return
    before = 0
    for b in blocks:
        before += bits.signed(bits.symbol(table))
        b[0] = before << low


def _ac_block(block: np.ndarray, bits: Bits, table: Table) -> None:
    k = 1
    while k < 64:
        run, size = divmod(bits.symbol(table), 16)
        if not size:
            if run != 15:
                return
            k += 16
            continue
        k += run
        block[k] = bits.signed(size)
        k += 1


def _sequential(blocks: np.ndarray, bits: Bits, dc: Table, ac: Table) -> None:
    before = 0
    for b in blocks:
        before += bits.signed(bits.symbol(dc))
        b[0] = before
        _ac_block(b, bits, ac)


def _ac_first(blocks: np.ndarray, bits: Bits, table: Table, first: int, last: int, low: int) -> None:
    width = last - first + 1
    if len(table.symbols) == 1 and table.symbols[0] >> 4 == 0 and table.symbols[0]:
        # the only code there is says: no run, so many bits; all coefficients lie at equal distances
        size, length = table.symbols[0], table.codes[table.symbols[0]][1]
        if size + length == 8:
            raw = bits.octets(len(blocks) * width).astype(np.int32)
            wrong = (raw >> size).any()
        else:
            grid = bits.many(len(blocks) * width * (length + size)).reshape(-1, length + size)
            raw = (grid[:, length:].astype(np.int32) << np.arange(size - 1, -1, -1)).sum(axis=1)
            wrong = grid[:, :length].any()
        if wrong:
            raise JpegError("no such code")
        v = np.where(raw >> (size - 1), raw, raw - (1 << size) + 1)
        blocks[:, first : last + 1] = (v << low).reshape(len(blocks), width)
        return
    i = 0
    while i < len(blocks):
        k = first
        while k <= last:
            run, size = divmod(bits.symbol(table), 16)
            if size:
                k += run
                blocks[i, k] = bits.signed(size) << low if size else 0
                k += 1
            elif run == 15:
                k += 16
            else:
                i += (1 << run) + (bits.take(run) if run else 0) - 1
                break
        i += 1


def _ac_refine(blocks: np.ndarray, bits: Bits, table: Table, first: int, last: int, low: int) -> None:
    one = 1 << low

    def correct(values: np.ndarray) -> None:
        """values: a view in which all non-zero entries get a correction bit, in order."""
        if values.all():
            b = bits.many(values.size).astype(np.int32).reshape(values.shape) << low
            values += np.where(values > 0, b, -b)
            return
        at = np.nonzero(values)
        b = bits.many(len(at[0])).astype(np.int32)
        values[at] += np.where(values[at] > 0, b, -b) << low

    i = 0
    while i < len(blocks):
        k, block, ended = first, blocks[i], 0
        while k <= last:
            run, size = divmod(bits.symbol(table), 16)
            if size == 0 and run < 15:
                ended = (1 << run) + (bits.take(run) if run else 0)
                break
            new = (one if bits.take(1) else -one) if size else 0
            while k <= last:
                if block[k]:
                    if bits.take(1):
                        block[k] += one if block[k] > 0 else -one
                elif run == 0:
                    if new:
                        block[k] = new
                    k += 1
                    break
                else:
                    run -= 1
                k += 1
        if ended:
            correct(block[k : last + 1])
            if ended > 1:
                correct(blocks[i + 1 : i + ended, first : last + 1])
            i += ended
        else:
            i += 1


# ---- encoding


def _marker(kind: int, body: bytes = b"") -> bytes:
    return bytes([0xFF, kind]) + (len(body) + 2).to_bytes(2, "big") + body


def _packed(bits: np.ndarray) -> bytes:
    """Bits as bytes, filled up with ones, zeros stuffed after each 0xFF."""
    if fill := -len(bits) % 8:
        bits = np.concatenate([bits, np.ones(fill, np.uint8)])
    return np.packbits(bits).tobytes().replace(b"\xff", b"\xff\x00")


def _table_marker(kind: int, table: Table) -> bytes:
    return _marker(0xC4, bytes([kind, *table.counts, *table.symbols]))


def _number_bits(v: int, n: int) -> list[int]:
    return [v >> i & 1 for i in range(n - 1, -1, -1)]


#: The tables of stored payloads: DC sizes 7 and 8, AC without runs and of size 7, an end-of-band run for refinements.
DC_TABLE = Table.of({7: 1, 8: 2})
AC_TABLE = Table.of({7: 1})


@lru_cache(256)
def _dc_segment(b: int) -> bytes:
    v = (b if b >= 128 else b - 255) >> 1
    size = abs(v).bit_length()
    code, length = DC_TABLE.codes[size]
    return _packed(np.array(_number_bits(code, length) + _number_bits(v if v > 0 else v + (1 << size) - 1, size), np.uint8))


@lru_cache(16)
def _run_table(run: int) -> bytes:
    return _table_marker(0x10, Table.of({run << 4: 1}))


def _scan_marker(ident: int, first: int, last: int, high: int, low: int) -> bytes:
    return _marker(0xDA, bytes([1, ident, 0, first, last, high << 4 | low]))


#: AC bands of the first passes (spectral selection).
BANDS = ((1, 5), (6, 63))


def _image(payload: np.ndarray, length: int) -> bytes:
    """payload: (units, 6, 64) bytes."""
    units = len(payload)
    y = payload[:, :4].reshape(units, 2, 2, 64).transpose(1, 0, 2, 3).reshape(-1, 64)  # rows of blocks
    planes = [y, payload[:, 4], payload[:, 5]]
    out = [
        b"\xff\xd8", _marker(0xFE, b"payload=%d" % length), _marker(0xDB, bytes([0]) + b"\x01" * 64),
        _marker(0xC2, bytes([8]) + (16).to_bytes(2, "big") + (16 * units).to_bytes(2, "big") + bytes([3, 1, 0x22, 0, 2, 0x11, 0, 3, 0x11, 0])),
        _table_marker(0x00, DC_TABLE), _table_marker(0x10, AC_TABLE), _marker(0xDD, (1).to_bytes(2, "big")),
    ]
    rst = [bytes([0xFF, 0xD0 + i]) for i in range(8)]
    for ident, p in enumerate(planes, 1):
        parts = [_dc_segment(b) + rst[i & 7] for i, b in enumerate(p[:, 0].tolist())]
        out += [_scan_marker(ident, 0, 0, 0, 1), b"".join(parts)[:-2]]
    out.append(_marker(0xDD, (0).to_bytes(2, "big")))
    for first, last in BANDS:
        for ident, p in enumerate(planes, 1):
            # the upper seven bits of a byte are just the bits that follow the code "0" of its coefficient: no 0xFF
            out += [_scan_marker(ident, first, last, 0, 1), (p[:, first : last + 1] >> 1).tobytes()]
    for ident, p in enumerate(planes, 1):
        dc = np.where(p[:, 0] >= 128, p[:, 0], p[:, 0] - np.uint8(255)) & 1
        out += [_scan_marker(ident, 0, 0, 1, 0), _packed(dc.astype(np.uint8))]
    for ident, p in enumerate(planes, 1):
        run = len(p).bit_length() - 1
        lowest = np.where(p[:, 1:] >= 128, p[:, 1:], ~p[:, 1:]) & 1  # of the magnitude
        head = np.array([0, *_number_bits(len(p) - (1 << run), run)], np.uint8)
        out += [_run_table(run), _scan_marker(ident, 1, 63, 1, 0), _packed(np.concatenate([head, lowest.ravel().astype(np.uint8)]))]
    out.append(b"\xff\xd9")
    return b"".join(out)


def store(payload: bytes) -> bytes:
    """The payload as one progressive JPEG, or several one after another."""
    most = MAX_UNITS * UNIT_BLOCKS * 64
    out = []
    for at in range(0, max(len(payload), 1), most):
        part = payload[at : at + most]
        units = max(1, -(-len(part) // (UNIT_BLOCKS * 64)))
        full = np.frombuffer(part.ljust(units * UNIT_BLOCKS * 64, b"\0"), np.uint8).reshape(units, UNIT_BLOCKS, 64)
        out.append(_image(full, len(part)))
    return b"".join(out)


def images(media: bytes) -> list[Image]:
    out, at = [], 0
    while at < len(media):
        image, at = decode(media, at)
        out.append(image)
    return out


def payload_of(image: Image) -> bytes:
    """The bytes that a stored image holds, from its coefficients."""
    if not image.comment.startswith(b"payload="):
        raise JpegError("holds no payload")
    y, cb, cr = (c.coefficients for c in image.components)
    units = cb.shape[1]
    blocks = np.empty((units, UNIT_BLOCKS, 64), np.int32)
    blocks[:, :4] = y.reshape(2, units, 2, 64).transpose(1, 0, 2, 3).reshape(units, 4, 64)
    blocks[:, 4], blocks[:, 5] = cb[0], cr[0]
    v = blocks.ravel()
    return np.where(v > 0, v, v + 255).astype(np.uint8).tobytes()[: int(image.comment[8:])]


def load(media: bytes) -> bytes:
    return b"".join(payload_of(x) for x in images(media))


def feature(tensors: list[np.ndarray]) -> str:
    """Mean colour, and a histogram of brightness in eighths (per mille), over all tensors."""
    n, sums, bins = 0, np.zeros(3), np.zeros(8)
    for t in tensors:
        n += t.shape[0] * t.shape[1]
        sums += [int(t[..., i].sum(dtype=np.int64)) for i in range(3)]
        bins += np.bincount((t[..., 1] >> 5).ravel(), minlength=8)
    rgb = "".join(f"{int(x):02x}" for x in np.rint(sums / max(n, 1)))
    return rgb + ":" + ",".join(str(int(x)) for x in np.rint(1000 * bins / max(n, 1)))
