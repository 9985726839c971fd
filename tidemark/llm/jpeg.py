"""A decoder for the JPEG images that motion-JPEG files of other writers hold: baseline DCT, and the lossless process with any predictor.

Entropy-coded samples are read bit by bit in Python; transforms run over all blocks of a component at once. Arithmetic coding,
progressive and hierarchical images raise ValueError, as do damaged ones.
"""

from __future__ import annotations

import struct
from functools import lru_cache

import numpy as np

# Fixed values of the standard: the order of coefficients, and the Huffman tables that motion JPEG may leave out of its frames.
ZIGZAG = np.array([
    0, 1, 8, 16, 9, 2, 3, 10, 17, 24, 32, 25, 18, 11, 4, 5, 12, 19, 26, 33, 40, 48, 41, 34, 27, 20, 13, 6, 7, 14, 21, 28,
    35, 42, 49, 56, 57, 50, 43, 36, 29, 22, 15, 23, 30, 37, 44, 51, 58, 59, 52, 45, 38, 31, 39, 46, 53, 60, 61, 54, 47, 55, 62, 63,
])


def _hex(text: str) -> bytes:
    return bytes.fromhex(text)


STANDARD = {
    (0, 0): (bytes([0, 1, 5, 1, 1, 1, 1, 1, 1, 0, 0, 0, 0, 0, 0, 0]), bytes(range(12))),
    (0, 1): (bytes([0, 3, 1, 1, 1, 1, 1, 1, 1, 1, 1, 0, 0, 0, 0, 0]), bytes(range(12))),
    (1, 0): (
        bytes([0, 2, 1, 3, 3, 2, 4, 3, 5, 5, 4, 4, 0, 0, 1, 0x7D]),
        _hex(
            "01020300041105122131410613516107227114328191a1082342b1c11552d1f02433627282090a161718191a25262728292a3435363738393a434445464748494a535455565758595a"
            "636465666768696a737475767778797a838485868788898a92939495969798999aa2a3a4a5a6a7a8a9aab2b3b4b5b6b7b8b9bac2c3c4c5c6c7c8c9cad2d3d4d5d6d7d8d9dae1e2e3e4e5e6e7e8e9eaf1f2f3f4f5f6f7f8f9fa"
        ),
    ),
    (1, 1): (
        bytes([0, 2, 1, 2, 4, 4, 3, 4, 7, 5, 4, 4, 0, 1, 2, 0x77]),
        _hex(
            "000102031104052131061241510761711322328108144291a1b1c109233352f0156272d10a162434e125f11718191a262728292a35363738393a434445464748494a535455565758595a"
            "636465666768696a737475767778797a82838485868788898a92939495969798999aa2a3a4a5a6a7a8a9aab2b3b4b5b6b7b8b9bac2c3c4c5c6c7c8c9cad2d3d4d5d6d7d8d9dae2e3e4e5e6e7e8e9eaf2f3f4f5f6f7f8f9fa"
        ),
    ),
}


@lru_cache(maxsize=32)
def lookup(lengths: bytes, symbols: bytes) -> tuple[list[int], list[int]]:
    """(symbol, code length) for each 16 bits that may come next; length 0 where no code fits."""
    if len(lengths) != 16 or sum(lengths) > len(symbols):
        raise ValueError("a damaged Huffman table")
    symbol, length, at, code = [0] * 65536, [0] * 65536, 0, 0
    for n, count in enumerate(lengths, 1):
        for _ in range(count):
            first, size = code << (16 - n), 1 << (16 - n)
            if first + size > 65536:
                raise ValueError("a damaged Huffman table")
            symbol[first : first + size], length[first : first + size] = [symbols[at]] * size, [n] * size
            at, code = at + 1, code + 1
        code <<= 1
    return symbol, length


class _Bits:
    def __init__(self, raw: bytes):
        self.raw, self.at, self.end = raw + b"\xff" * 8, 0, 8 * len(raw)

    def take(self, n: int) -> int:
        at = self.at
        self.at = at + n
        if self.at > self.end:
            raise ValueError("a JPEG image that ends early")
        return (int.from_bytes(self.raw[at >> 3 : (at >> 3) + 4], "big") >> (32 - n - (at & 7))) & ((1 << n) - 1) if n else 0

    def symbol(self, table) -> int:
        at = self.at
        peek = (int.from_bytes(self.raw[at >> 3 : (at >> 3) + 3], "big") >> (8 - (at & 7))) & 0xFFFF
        n = table[1][peek]
        if not n or at + n > self.end:
            raise ValueError("a code that the table lacks")
        self.at = at + n
        return table[0][peek]

    def signed(self, n: int) -> int:
        """A difference of n bits, lower half negative."""
        v = self.take(n)
        return v if n == 0 or v >> (n - 1) else v - (1 << n) + 1


def _dct() -> np.ndarray:
    k, x = np.arange(8)[:, None], np.arange(8)[None, :]
    out = np.cos((2 * x + 1) * k * np.pi / 16) / 2
    out[0] /= np.sqrt(2)
    return out


DCT = _dct()


class _Component:
    def __init__(self, number: int, h: int, v: int, quant: int):
        self.number, self.h, self.v, self.quant = number, h, v, quant


def _segments(image: bytes):
    """(marker, body, scan data or None) up to the end mark."""
    if image[:2] != b"\xff\xd8":
        raise ValueError("not a JPEG image")
    at = 2
    while at < len(image):
        if image[at] != 0xFF:
            raise ValueError("a damaged JPEG image")
        while at < len(image) and image[at] == 0xFF:
            at += 1
        mark = image[at] if at < len(image) else 0xD9
        at += 1
        if mark == 0xD9:
            return
        if mark == 0x01 or 0xD0 <= mark <= 0xD7:
            continue
        if at + 2 > len(image):
            raise ValueError("a JPEG image that ends early")
        (size,) = struct.unpack_from(">H", image, at)
        body, at = image[at + 2 : at + size], at + size
        data = None
        if mark == 0xDA:
            start = at
            while True:  # to the next marker that is neither a stuffed byte nor a restart
                at = image.find(b"\xff", at)
                if at < 0 or at + 1 >= len(image):
                    raise ValueError("a JPEG image that ends early")
                if image[at + 1] == 0 or 0xD0 <= image[at + 1] <= 0xD7:
                    at += 2
                elif image[at + 1] == 0xFF:
                    at += 1
                else:
                    break
            data = image[start:at]
        yield mark, body, data


def _intervals(data: bytes) -> list[bytes]:
    """Entropy-coded parts between restart marks, without stuffed bytes."""
    out, start, at = [], 0, 0
    while (at := data.find(b"\xff", at)) >= 0:
        following = data[at + 1 : at + 2]
        if following and 0xD0 <= following[0] <= 0xD7:
            out.append(data[start:at])
            start = at + 2
        at += 1 if following == b"\xff" else 2
    return [p.rstrip(b"\xff").replace(b"\xff\x00", b"\xff") for p in [*out, data[start:]]]


def decode(image: bytes) -> np.ndarray:
    """The first component's samples (rows, columns), 8 bits each: brightness, for all but rare color spaces."""
    quants: dict[int, np.ndarray] = {}
    tables = {k: lookup(*v) for k, v in STANDARD.items()}
    frame, restart, planes = None, 0, {}
    for mark, body, data in _segments(image):
        if mark == 0xDB:
            at = 0
            while at < len(body):
                wide, number = body[at] >> 4, body[at] & 15
                quants[number] = np.frombuffer(body, ">u2" if wide else "u1", 64, at + 1).astype(np.int64)
                at += 1 + (128 if wide else 64)
        elif mark == 0xC4:
            at = 0
            while at < len(body):
                n = sum(body[at + 1 : at + 17])
                tables[body[at] >> 4, body[at] & 15] = lookup(body[at + 1 : at + 17], body[at + 17 : at + 17 + n])
                at += 17 + n
        elif mark in (0xC0, 0xC1, 0xC3):
            bits, height, width, n = struct.unpack_from(">BHHB", body)
            if bits != 8 or not height or not width or not n:
                raise ValueError("a JPEG image without 8-bit samples or a size")
            frame = (mark, height, width, [_Component(body[6 + 3 * i], body[7 + 3 * i] >> 4, body[7 + 3 * i] & 15, body[8 + 3 * i]) for i in range(n)])
        elif 0xC2 <= mark <= 0xCF and mark not in (0xC8, 0xCC):
            raise ValueError("a JPEG process other than baseline and lossless")
        elif mark == 0xDD:
            (restart,) = struct.unpack(">H", body[:2])
        elif mark == 0xDA:
            if frame is None:
                raise ValueError("a scan without a frame")
            kind, height, width, components = frame
            of = {c.number: c for c in components}
            chosen = [(of[body[1 + 2 * i]], body[2 + 2 * i]) for i in range(body[0])]
            read = _lossless if kind == 0xC3 else _baseline
            planes |= read(_intervals(data), chosen, components, height, width, restart, tables, quants, body[1 + 2 * body[0] :])
    if frame is None or frame[3][0].number not in planes:
        raise ValueError("a JPEG image without its first component")
    first = frame[3][0]
    plane, most = planes[first.number], [max(getattr(c, x) for c in frame[3]) for x in "vh"]
    plane = plane.repeat(most[0] // first.v, 0).repeat(most[1] // first.h, 1)
    return plane[: frame[1], : frame[2]]


def _baseline(parts, chosen, components, height, width, restart, tables, quants, tail) -> dict[int, np.ndarray]:
    mh, mv = max(c.h for c in components), max(c.v for c in components)
    alone = len(chosen) == 1
    # Units of a scan: interleaved blocks of all components, or the blocks of one.
    across, down = -(-width // (8 * mh)), -(-height // (8 * mv))
    grids = {c.number: np.zeros((down * c.v, across * c.h, 64), np.int64) for c, _ in chosen}
    if alone:
        c = chosen[0][0]
        units = [(-(-height * c.v // (8 * mv))), (-(-width * c.h // (8 * mh)))]
    else:
        units = [down, across]
    n, done = units[0] * units[1], 0
    for part in parts:
        bits, last = _Bits(part), {c.number: 0 for c, _ in chosen}
        for unit in range(done, min(n, done + restart) if restart else n):
            y, x = divmod(unit, units[1])
            for c, which in chosen:
                dc, ac, grid = tables[0, which >> 4], tables[1, which & 15], grids[c.number]
                for dy in range(1 if alone else c.v):
                    for dx in range(1 if alone else c.h):
                        block = grid[y, x] if alone else grid[y * c.v + dy, x * c.h + dx]
                        last[c.number] += bits.signed(bits.symbol(dc))
                        block[0] = last[c.number]
                        k = 1
                        while k < 64:
                            run, size = divmod(bits.symbol(ac), 16)
                            if not size:
                                if run != 15:
                                    break
                                k += 16
                                continue
                            k += run
                            if k > 63:
                                raise ValueError("a block with too many coefficients")
                            block[k] = bits.signed(size)
                            k += 1
            done = unit + 1
    if done < n:
        raise ValueError("a JPEG image that ends early")
    out = {}
    for c, _ in chosen:
        if c.quant not in quants:
            raise ValueError("a component without a quantization table")
        grid = grids[c.number]
        flat = np.zeros_like(grid)
        flat[:, :, ZIGZAG] = grid * quants[c.quant]
        blocks = DCT.T @ flat.reshape(*grid.shape[:2], 8, 8).astype(np.float64) @ DCT
        samples = np.clip(np.floor(blocks + 128.5), 0, 255).astype(np.uint8)
        out[c.number] = samples.transpose(0, 2, 1, 3).reshape(grid.shape[0] * 8, grid.shape[1] * 8)
    return out


def _lossless(parts, chosen, components, height, width, restart, tables, quants, tail) -> dict[int, np.ndarray]:
    if any(c.h != 1 or c.v != 1 for c in components):
        raise ValueError("a lossless image with components of several sizes")
    predictor, shift = tail[0], tail[2] & 15
    if not 1 <= predictor <= 7 or restart % width:
        raise ValueError("a lossless image with an unknown predictor or restarts inside rows")
    planes = {c.number: np.zeros((height, width), np.int64) for c, _ in chosen}
    rows = restart // width or height
    if len(parts) * rows < height:
        raise ValueError("a JPEG image that ends early")
    for i, part in enumerate(parts):
        bits = _Bits(part)
        for y in range(i * rows, min(height, (i + 1) * rows)):
            lines = [([0] * width, planes[c.number][y - 1].tolist(), tables[0, which >> 4]) for c, which in chosen]
            for x in range(width):
                for line, above, table in lines:
                    s = bits.symbol(table)
                    d = 32768 if s == 16 else bits.signed(s)
                    if y == i * rows:
                        p = line[x - 1] if x else 1 << (7 - shift)
                    elif not x:
                        p = above[0]
                    else:
                        a, b, c = line[x - 1], above[x], above[x - 1]
                        p = (a, b, c, a + b - c, a + ((b - c) >> 1), b + ((a - c) >> 1), (a + b) >> 1)[predictor - 1]
                    line[x] = (p + d) & 0xFFFF
            for (c, _), (line, _, _) in zip(chosen, lines):
                planes[c.number][y] = line
    return {k: (v << shift).astype(np.uint8) for k, v in planes.items()}
