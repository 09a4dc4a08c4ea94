"""Progressive JPEG in numpy: a decoder that accumulates spectral-selection and
successive-approximation scans into coefficient arrays, and an encoder that carries bytes as
coefficients.

The decoder reads any Huffman-coded progressive file with one or three components (8-bit
samples). Where a scan's table has a single symbol, code words have a fixed width and the
whole scan is read at once; other scans are read code by code."""
from __future__ import annotations

import struct
from dataclasses import dataclass, field

import numpy as np

# Place in the block of the k-th coefficient on the zig-zag path.
ZIGZAG = np.array(sorted(range(64), key=lambda i: (i // 8 + i % 8, (i // 8) if (i // 8 + i % 8) % 2 else (i % 8))))
RESTARTS = np.arange(0xD0, 0xD8, dtype=np.uint8)


# ---- entropy-coded bytes -----------------------------------------------------------------
def stuffed(bits: np.ndarray) -> bytes:
    """Packs bits, fills the last byte with ones and puts a zero behind every 255."""
    short = -len(bits) % 8
    if short:
        bits = np.concatenate([bits, np.ones(short, np.uint8)])
    return np.packbits(bits).tobytes().replace(b"\xff", b"\xff\x00")


def unstuffed(data: np.ndarray) -> np.ndarray:
    return np.frombuffer(data.tobytes().replace(b"\xff\x00", b"\xff"), np.uint8)


class Codes:
    """A Huffman table: code words by (length, value)."""

    def __init__(self, counts: bytes, symbols: bytes) -> None:
        self.only = symbols[0] if len(symbols) == 1 and counts[0] == 1 else None
        self.by, code, k = {}, 0, 0
        for length in range(1, 17):
            for _ in range(counts[length - 1]):
                self.by[length, code] = symbols[k]
                code, k = code + 1, k + 1
            code <<= 1


class Bits:
    def __init__(self, data: np.ndarray) -> None:
        self.bits, self.at = np.unpackbits(data), 0

    def take(self, n: int) -> int:
        value = 0
        for b in self.bits[self.at:self.at + n].tolist():
            value = value * 2 + b
        self.at += n
        return value

    def symbol(self, codes: Codes) -> int:
        code = 0
        for length in range(1, 17):
            code = code * 2 + int(self.bits[self.at])
            self.at += 1
            if (found := codes.by.get((length, code))) is not None:
                return found
        raise ValueError("no such code word")


def extended(value: int, size: int) -> int:
    """A magnitude's bits as a signed number."""
    return value if size == 0 or value >> (size - 1) else value - (1 << size) + 1


# ---- scans -------------------------------------------------------------------------------
def _segments(data: np.ndarray, restart: int, units: int) -> list[tuple[np.ndarray, int]]:
    """Unstuffed entropy-coded pieces between restart markers, each with its number of units."""
    if not restart:
        return [(unstuffed(data), units)]
    at = np.flatnonzero((data[:-1] == 255) & np.isin(data[1:], RESTARTS))
    cuts = [0, *(at + 2).tolist()]
    ends = [*at.tolist(), len(data)]
    return [(unstuffed(data[a:b]), min(restart, units - i * restart)) for i, (a, b) in enumerate(zip(cuts, ends, strict=True))]


def _dc_first(data: np.ndarray, restart: int, blocks: list[list[np.ndarray]], codes: list[Codes], low: int, n: int) -> None:
    """blocks[c]: for each unit the component's blocks as index arrays into its coefficients."""
    if len(blocks) == 1 and restart == 1 and codes[0].only == 7 and len(data) == 3 * n - 2 and blocks[0][1].shape[1] == 1:
        coef, at = blocks[0]
        value = (data[::3] & 0x7F).astype(np.int32)
        coef[at[:, 0], 0] = np.where(value >= 64, value, value - 127) << low
        return
    unit = 0
    for piece, units in _segments(data, restart, n):
        bits, last = Bits(piece), [0] * len(blocks)
        for u in range(unit, unit + units):
            for c, (coef, at) in enumerate(blocks):
                for b in at[u]:
                    size = bits.symbol(codes[c])
                    last[c] += extended(bits.take(size), size)
                    coef[b, 0] = last[c] << low
        unit += units


def _dc_refine(data: np.ndarray, restart: int, blocks: list, low: int, n: int) -> None:
    unit = 0
    for piece, units in _segments(data, restart, n):
        bits, k = np.unpackbits(piece).astype(np.int32), 0
        per = sum(at.shape[1] for _, at in blocks)
        grid = bits[: units * per].reshape(units, per)
        for coef, at in blocks:
            m = at.shape[1]
            coef[at[unit:unit + units].ravel(), 0] |= grid[:, k:k + m].ravel() << low
            k += m
        unit += units


def _ac_first(data: np.ndarray, restart: int, coef: np.ndarray, at: np.ndarray, codes: Codes, band: tuple[int, int], low: int) -> None:
    s, e = band
    k, n, size = e - s + 1, len(at), codes.only
    if not restart and size is not None and 0 < size <= 8:
        field_bits = np.unpackbits(unstuffed(data))[: n * k * (size + 1)].reshape(n * k, size + 1)
        wide = np.zeros((n * k, 8), np.uint8)
        wide[:, 8 - size:] = field_bits[:, 1:]
        value = np.packbits(wide, axis=1)[:, 0].astype(np.int32)
        value = np.where(value >> (size - 1), value, value - (1 << size) + 1) << low
        coef[at, s:e + 1] = value.reshape(n, k)
        return
    unit = 0
    for piece, units in _segments(data, restart, n):
        bits, run = Bits(piece), 0
        for b in at[unit:unit + units]:
            if run:
                run -= 1
                continue
            k = s
            while k <= e:
                zeros, size = divmod(bits.symbol(codes), 16)
                if size == 0 and zeros < 15:
                    run = (1 << zeros) - 1 + bits.take(zeros)
                    break
                k += zeros
                if size:
                    coef[b, k] = extended(bits.take(size), size) << low
                k += 1
        unit += units


def _ac_refine(data: np.ndarray, restart: int, coef: np.ndarray, at: np.ndarray, codes: Codes, band: tuple[int, int], low: int) -> None:
    s, e = band
    unit = 0
    dense = bool((coef[at, s:e + 1] != 0).all())
    for piece, units in _segments(data, restart, len(at)):
        bits, run, i = Bits(piece), 0, unit

        def correct(b: int, k: int, bits: Bits = bits) -> None:
            if bits.take(1):
                coef[b, k] += (1 << low) if coef[b, k] > 0 else -(1 << low)

        while i < unit + units:
            b, k = at[i], s
            if not run:
                while k <= e:
                    zeros, size = divmod(bits.symbol(codes), 16)
                    if size == 0 and zeros < 15:
                        run = (1 << zeros) + bits.take(zeros)
                        break
                    fresh = (1 << low if bits.take(1) else -(1 << low)) if size else 0
                    while k <= e:
                        if coef[b, k]:
                            correct(b, k)
                        elif zeros == 0:
                            break
                        else:
                            zeros -= 1
                        k += 1
                    if fresh:
                        coef[b, k] = fresh
                    k += 1
            if run and dense and k == s:  # every coefficient has a correction bit: all blocks of the run at once
                own = at[i:i + run]
                width = e - s + 1
                step = bits.bits[bits.at:bits.at + len(own) * width].astype(np.int32).reshape(len(own), width) << low
                now = coef[own, s:e + 1]
                coef[own, s:e + 1] = now + np.where(now > 0, step, -step)
                bits.at += len(own) * width
                i, run = i + len(own), 0
                continue
            if run:
                for j in range(k, e + 1):
                    if coef[b, j]:
                        correct(b, j)
                run -= 1
            i += 1
        unit += units


# ---- files -------------------------------------------------------------------------------
@dataclass
class Image:
    width: int
    height: int
    #: For each component: sampling (h, v), block rows, block columns, quantisation table
    #: in path order, coefficients in path order (blocks, 64).
    parts: list[dict] = field(default_factory=list)
    comment: bytes = b""


def read(data: bytes) -> Image:
    """Parses a progressive file and accumulates its scans."""
    raw = np.frombuffer(data, np.uint8)
    ff = np.flatnonzero(raw[:-1] == 255)
    after = raw[ff + 1]
    stops = ff[(after != 0) & (after != 255) & ((after < 0xD0) | (after > 0xD7))]
    tables, quant, image, restart, at = {}, {}, None, 0, 2
    comment = b""
    while at < len(data):
        kind = data[at + 1]
        if kind == 0xD9:
            break
        size = struct.unpack(">H", data[at + 2:at + 4])[0]
        body = data[at + 4:at + 2 + size]
        at += 2 + size
        if kind == 0xDB:
            while body:
                wide, name = divmod(body[0], 16)
                n = 128 if wide else 64
                quant[name] = np.frombuffer(body[1:1 + n], ">u2" if wide else "u1").astype(np.int32)
                body = body[1 + n:]
        elif kind == 0xC4:
            while body:
                n = sum(body[1:17])
                tables[body[0]] = Codes(body[1:17], body[17:17 + n])
                body = body[17 + n:]
        elif kind == 0xDD:
            restart = struct.unpack(">H", body)[0]
        elif kind == 0xFE:
            comment = body
        elif kind == 0xC2:
            height, width, n = struct.unpack(">HHB", body[1:6])
            image = Image(width, height)
            own = [body[6 + 3 * i:9 + 3 * i] for i in range(n)]
            most = [max(c[1] >> 4 for c in own), max(c[1] & 15 for c in own)]
            across, down = -(-width // (8 * most[0])), -(-height // (8 * most[1]))
            for c in own:
                h, v = c[1] >> 4, c[1] & 15
                image.parts.append({"id": c[0], "h": h, "v": v, "q": c[2], "rows": down * v, "cols": across * h,
                                    "own": (-(-height * v // (8 * most[1])), -(-width * h // (8 * most[0]))), "coef": np.zeros((down * v * across * h, 64), np.int32), "units": {}})
        elif 0xC0 <= kind <= 0xCF and kind not in (0xC4, 0xC8, 0xCC):
            raise ValueError("not a Huffman-coded progressive file")
        elif kind == 0xDA:
            n = body[0]
            chosen = [next(p for p in image.parts if p["id"] == body[1 + 2 * i]) for i in range(n)]
            names = [body[2 + 2 * i] for i in range(n)]
            s, e, a = body[1 + 2 * n:4 + 2 * n]
            high, low = divmod(a, 16)
            end = int(stops[np.searchsorted(stops, at)])
            _scan(raw[at:end], restart, image, chosen, names, tables, (s, e), high, low)
            at = end
    for p in image.parts:
        p["quant"] = quant[p["q"]]
    image.comment = comment
    return image


def _units(p: dict, alone: bool, image: Image) -> np.ndarray:
    """Block indices by coding unit: single blocks in raster order, or a component's blocks
    of each interleaved unit."""
    grid = np.arange(p["rows"] * p["cols"]).reshape(p["rows"], p["cols"])
    if alone:
        rows, cols = p["own"]
        return grid[:rows, :cols].reshape(-1, 1)
    v, h = p["v"], p["h"]
    return grid.reshape(p["rows"] // v, v, p["cols"] // h, h).transpose(0, 2, 1, 3).reshape(-1, v * h)


def _scan(data: np.ndarray, restart: int, image: Image, chosen: list[dict], names: list[int], tables: dict, band: tuple[int, int], high: int, low: int) -> None:
    alone = len(chosen) == 1
    for p in chosen:
        if alone not in p["units"]:  # the same for all scans of its kind
            p["units"][alone] = _units(p, alone, image)
    blocks = [(p["coef"], p["units"][alone]) for p in chosen]
    n = len(blocks[0][1])
    if band[0] == 0 and high == 0:
        _dc_first(data, restart, blocks, [tables[x >> 4] for x in names], low, n)
    elif band[0] == 0:
        _dc_refine(data, restart, blocks, low, n)
    else:
        step = _ac_refine if high else _ac_first
        step(data, restart, blocks[0][0], blocks[0][1][:, 0], tables[16 + (names[0] & 15)], band, low)


# ---- samples -----------------------------------------------------------------------------
_SCALE = 11
_line = np.array([[round(2**_SCALE * (np.sqrt(0.125) if u == 0 else 0.5) * np.cos((2 * x + 1) * u * np.pi / 16)) for x in range(8)] for u in range(8)], float)
#: Two-dimensional basis, rows in path order. Whole numbers: products and sums stay exact in
#: doubles, so samples don't depend on the order in which a library adds.
BASIS = np.einsum("ux,vy->uvxy", _line, _line).reshape(64, 64)[ZIGZAG]


def samples(p: dict) -> np.ndarray:
    """One component's samples, 0 to 255, as 32-bit numbers."""
    flat = (p["coef"] * p["quant"]).astype(float) @ BASIS
    flat = np.clip(np.floor((flat + 2.0 ** (2 * _SCALE - 1)) * 2.0 ** (-2 * _SCALE)) + 128, 0, 255).astype(np.int32)
    return flat.reshape(p["rows"], p["cols"], 8, 8).transpose(0, 2, 1, 3).reshape(p["rows"] * 8, p["cols"] * 8)


def rgb(image: Image) -> np.ndarray:
    """(height, width, 3) bytes at full resolution; chroma terms are computed at their own
    resolution and repeated."""
    parts = image.parts
    h, v = max(p["h"] for p in parts), max(p["v"] for p in parts)

    def full(x: np.ndarray, p: dict) -> np.ndarray:
        x = x if p["v"] == v else np.repeat(x, v // p["v"], 0)
        x = x if p["h"] == h else np.repeat(x, h // p["h"], 1)
        return x[: image.height, : image.width]

    y = full(samples(parts[0]), parts[0])
    if len(parts) == 1:
        return np.repeat(y.astype(np.uint8)[:, :, None], 3, 2)
    cb, cr = samples(parts[1]) - 128, samples(parts[2]) - 128
    out = np.empty((*y.shape, 3), np.uint8)
    # The usual conversion, times 2^16.
    out[:, :, 0] = np.clip(y + full((91881 * cr + 32768) >> 16, parts[2]), 0, 255)
    out[:, :, 1] = np.clip(y - full((22554 * cb + 46802 * cr + 32768) >> 16, parts[1]), 0, 255)
    out[:, :, 2] = np.clip(y + full((116130 * cb + 32768) >> 16, parts[1]), 0, 255)
    return out


# ---- bytes as coefficients -----------------------------------------------------------------
#: A byte b travels as coefficient OFFSET + b: always nine bits, so every code word of a scan
#: has one width.
OFFSET = 256


def _segment(kind: int, body: bytes) -> bytes:
    return bytes([255, kind]) + struct.pack(">H", len(body) + 2) + body


def _table(name: int, *symbols: int) -> bytes:
    counts = bytes([1, 1][: len(symbols)] + [0] * (16 - len(symbols)))
    return _segment(0xC4, bytes([name]) + counts + bytes(symbols))


def _sos(comps: list[int], s: int, e: int, high: int, low: int) -> bytes:
    return _segment(0xDA, bytes([len(comps)]) + b"".join(bytes([c, 0]) for c in comps) + bytes([s, e, high * 16 + low]))


def _fields(values: np.ndarray) -> np.ndarray:
    """Each byte as a zero (its code word) and its eight bits."""
    out = np.zeros((values.size, 9), np.uint8)
    out[:, 1:] = np.unpackbits(values.reshape(-1, 1), axis=1)
    return out.ravel()


_HEAD = b"\xff\xd8"
_QUANT = _segment(0xDB, bytes([0]) + bytes([1]) * 64)


def write(payload: bytes) -> bytes:
    """A progressive 4:2:0 file whose coefficients are the payload's bytes, 64 to a block,
    six blocks to a unit (four of luma, one of each chroma); the last unit is filled up."""
    blocks = -(-len(payload) // 64)
    units = max(1, -(-blocks // 6))
    across = int(np.ceil(np.sqrt(units)))
    down = -(-units // across)
    data = np.full(across * down * 384, 255, np.uint8)
    data[: len(payload)] = np.frombuffer(payload, np.uint8)
    data = data.reshape(down, across, 6, 64)
    luma = data[:, :, :4].reshape(down, across, 2, 2, 64).transpose(0, 2, 1, 3, 4).reshape(-1, 64)
    comps = [luma, data[:, :, 4].reshape(-1, 64), data[:, :, 5].reshape(-1, 64)]
    out = [_HEAD, _segment(0xFE, struct.pack(">Q", len(payload))), _QUANT,
           _segment(0xC2, struct.pack(">BHHB", 8, down * 16, across * 16, 3) + bytes([1, 0x22, 0, 2, 0x11, 0, 3, 0x11, 0]))]
    out += [_table(0, 7), _segment(0xDD, b"\0\1")]
    for c, b in enumerate(comps, 1):  # first seven bits of DC, a restart after every block
        n = len(b)
        body = np.empty((n, 3), np.uint8)
        body[:, 0] = 64 + (b[:, 0] >> 2)
        body[:, 1] = 255
        body[:, 2] = RESTARTS[np.arange(n) % 8]
        out += [_sos([c], 0, 0, 0, 2), body.tobytes()[:-2]]
    out.append(_segment(0xDD, b"\0\0"))
    mixed = data[:, :, :, 0].reshape(-1)  # interleaved order is the payload's own
    for low in (1, 0):
        out += [_sos([1, 2, 3], 0, 0, low + 1, low), stuffed((mixed >> low) & 1)]
    out.append(_table(16, 8))
    for c, b in enumerate(comps, 1):
        for s, e in ((1, 5), (6, 63)):
            out += [_sos([c], s, e, 0, 1), stuffed(_fields(128 + (b[:, s:e + 1] >> 1)))]
    for c, b in enumerate(comps, 1):
        n, bits = len(b), (b[:, 1:] & 1)
        runs = [32767] * (n // 32767) + ([n % 32767] if n % 32767 else [])
        last = runs[-1].bit_length() - 1
        out.append(_table(16, last * 16, 14 * 16) if last != 14 and len(runs) > 1 else _table(16, last * 16))
        parts, at = [], 0
        for r in runs:
            e = r.bit_length() - 1
            word = [0] if e == last else [1, 0]
            parts.append(np.array(word + [(r - (1 << e)) >> (e - 1 - i) & 1 for i in range(e)], np.uint8))
            parts.append(bits[at:at + r].ravel())
            at += r
        out += [_sos([c], 1, 63, 1, 0), stuffed(np.concatenate(parts))]
    return b"".join([*out, b"\xff\xd9"])


def carried(image: Image) -> bytes:
    """The payload that ``write`` put into a file, from its accumulated coefficients."""
    luma, *chroma = [(p["coef"] - OFFSET).astype(np.uint8) for p in image.parts]
    down, across = image.parts[1]["rows"], image.parts[1]["cols"]
    data = np.empty((down, across, 6, 64), np.uint8)
    data[:, :, :4] = luma.reshape(down, 2, across, 2, 64).transpose(0, 2, 1, 3, 4).reshape(down, across, 4, 64)
    for i, c in enumerate(chroma):
        data[:, :, 4 + i] = c.reshape(down, across, 64)
    return data.tobytes()[: struct.unpack(">Q", image.comment)[0]]
