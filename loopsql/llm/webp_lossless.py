"""Lossless WebP (VP8L) codec: bit stream, prefix codes, back-references, colour cache, transforms.

The decoder handles the whole lossless format: simple and normal prefix codes, meta prefix
groups, back-references with the distance map, colour cache, and the predictor, cross-colour,
subtract-green and palette transforms.  The next fifteen bits at every place of the stream are laid out by
numpy, so that a prefix code is one look-up in a table; the inverse predictor runs along wave
fronts of pixels that do not need each other, and the other transforms on whole images.

:func:`encode` makes any of these features on request.  :func:`encode_bytes` stores a byte payload,
a byte for each pixel, with back-references and prefix codes, and with a bundled palette where at
most sixteen bytes differ.  Neighbouring bytes of text predict each other badly, and a cache of one-byte
pixels only repeats the literals, so it uses neither predictors nor the cache.
"""

from __future__ import annotations

import heapq
import struct
from array import array
from dataclasses import dataclass, field
from functools import cache

import numpy as np

MAX_SIDE = 1 << 14
PREDICTOR, CROSS_COLOUR, SUBTRACT_GREEN, PALETTE = range(4)
HASH = 0x1E35A7BD
# Fixed values of the format: the order in which code-length code lengths are stored.
LENGTH_ORDER = (17, 18, 0, 1, 2, 3, 4, 5, 16, 6, 7, 8, 9, 10, 11, 12, 13, 14, 15)
# Fixed values of the format: (x, y) offsets of the 120 nearest back-reference distances.
NEAR = (
    (0, 1), (1, 0), (1, 1), (-1, 1), (0, 2), (2, 0), (1, 2), (-1, 2), (2, 1), (-2, 1), (2, 2), (-2, 2), (0, 3), (3, 0), (1, 3), (-1, 3), (3, 1), (-3, 1),
    (2, 3), (-2, 3), (3, 2), (-3, 2), (0, 4), (4, 0), (1, 4), (-1, 4), (4, 1), (-4, 1), (3, 3), (-3, 3), (2, 4), (-2, 4), (4, 2), (-4, 2), (0, 5), (3, 4),
    (-3, 4), (4, 3), (-4, 3), (5, 0), (1, 5), (-1, 5), (5, 1), (-5, 1), (2, 5), (-2, 5), (5, 2), (-5, 2), (4, 4), (-4, 4), (3, 5), (-3, 5), (5, 3), (-5, 3),
    (0, 6), (6, 0), (1, 6), (-1, 6), (6, 1), (-6, 1), (2, 6), (-2, 6), (6, 2), (-6, 2), (4, 5), (-4, 5), (5, 4), (-5, 4), (3, 6), (-3, 6), (6, 3), (-6, 3),
    (0, 7), (7, 0), (1, 7), (-1, 7), (5, 5), (-5, 5), (7, 1), (-7, 1), (4, 6), (-4, 6), (6, 4), (-6, 4), (2, 7), (-2, 7), (7, 2), (-7, 2), (3, 7), (-3, 7),
    (7, 3), (-7, 3), (5, 6), (-5, 6), (6, 5), (-6, 5), (8, 0), (4, 7), (-4, 7), (7, 4), (-7, 4), (8, 1), (8, 2), (6, 6), (-6, 6), (8, 3), (5, 7), (-5, 7),
    (7, 5), (-7, 5), (8, 4), (6, 7), (-6, 7), (7, 6), (-7, 6), (8, 5), (7, 7), (-7, 7), (8, 6), (8, 7),
)


WORD = 15  # bits of the longest code word
SLAB = 1 << 16  # bits whose windows are laid out at once
_bits = (np.arange(1 << WORD)[:, None] >> np.arange(WORD)) & 1
REVERSED = (_bits << np.arange(WORD)[::-1]).sum(axis=1)  # numbers of fifteen bits read from the other end
EIGHT, LOW = np.arange(8, dtype=np.uint32), np.uint32((1 << WORD) - 1)
NONE = 1 << 20  # entry of bits that no code word begins


class Reader:
    def __init__(self, data: bytes):
        self.data, self.at = data, 0

    def read(self, n: int) -> int:
        lo = self.at >> 3
        value = int.from_bytes(self.data[lo : lo + (n + 14 >> 3)], "little") >> (self.at & 7)
        self.at += n
        return value & ((1 << n) - 1)

    def windows(self, bits: int) -> tuple[int, np.ndarray]:
        """(place of the first, the next fifteen bits at each place) of a slab that begins at or just before the reader."""
        lo = self.at >> 3
        some = self.data[lo : lo + bits // 8 + 2]
        if len(some) < bits // 8 + 2:
            some += bytes(64)  # a little over the end, where the bits are zero
        part = np.frombuffer(some, np.uint8).astype(np.uint32)
        wide = part[:-2] | part[1:-1] << 8 | part[2:] << 16
        return 8 * lo, ((wide[:, None] >> EIGHT) & LOW).ravel()


@cache
def turned(n: int) -> np.ndarray:
    """All numbers of n bits, read from the other end."""
    return REVERSED[: 1 << n] >> (WORD - n)


class Prefix:
    """A canonical prefix code as a table: the next bits, as many as the longest word has, give symbol * 16 + length."""

    def __init__(self, lengths: list[int]):
        used = [s for s, n in enumerate(lengths) if n]
        self.only = used[0] if len(used) == 1 else None if used else 0
        if self.only is not None:  # the one symbol takes no bits
            self.mask, self.array, self.table = 0, np.array([self.only << 4]), [self.only << 4]
            return
        used.sort(key=lengths.__getitem__)  # by length, then by symbol
        sizes = np.array([lengths[s] for s in used])
        longest = int(sizes[-1])
        filled = np.repeat(np.array(used) << 4 | sizes, 1 << (longest - sizes))  # in the order of the words
        if len(filled) > 1 << longest:
            raise ValueError("more code words than there are")
        if len(filled) < 1 << longest:
            filled = np.concatenate([filled, np.full((1 << longest) - len(filled), NONE)])
        self.mask, self.array = (1 << longest) - 1, filled[turned(longest)]
        self.table = self.array.tolist()

    def read(self, bits: Reader) -> int:
        lo = bits.at >> 3
        e = self.table[int.from_bytes(bits.data[lo : lo + 3], "little") >> (bits.at & 7) & self.mask]
        if e == NONE:
            raise ValueError("a code word that the prefix code does not have")
        bits.at += e & 15
        return e >> 4


def read_prefix(bits: Reader, alphabet: int) -> Prefix:
    lengths = [0] * alphabet
    if bits.read(1):
        two = bits.read(1)
        lengths[bits.read(8 if bits.read(1) else 1)] = 1
        if two:
            lengths[bits.read(8)] = 1
        return Prefix(lengths)
    of_lengths = [0] * 19
    for k in LENGTH_ORDER[: 4 + bits.read(4)]:
        of_lengths[k] = bits.read(3)
    code = Prefix(of_lengths)
    left = 2 + bits.read(2 + 2 * bits.read(3)) if bits.read(1) else alphabet
    at, last = 0, 8
    while at < alphabet and left:
        left -= 1
        k = code.read(bits)
        if k < 16:
            lengths[at] = k
            last, at = k or last, at + 1
        else:
            extra, least = ((2, 3), (3, 3), (7, 11))[k - 16]
            run = least + bits.read(extra)
            lengths[at : at + run] = [last if k == 16 else 0] * run
            at += run
    if len(lengths) > alphabet:
        raise ValueError("code lengths run over the alphabet")
    return Prefix(lengths)


_groups: dict[tuple, tuple[list[Prefix], int]] = {}
_spans: list[int] = []


def read_group(bits: Reader, sizes: tuple[int, ...]) -> list[Prefix]:
    """The prefix codes of one group; a section of the same bits as one read before is not read again."""
    lo, phase = bits.at >> 3, bits.at & 7
    for n in _spans:
        if (got := _groups.get((phase, sizes, bits.data[lo : lo + n]))) is not None:
            bits.at += got[1]
            return got[0]
    began = bits.at
    codes = [read_prefix(bits, n) for n in sizes]
    n = (bits.at + 7 >> 3) - lo
    if n in _spans or len(_spans) < 2:
        if len(_groups) >= 64:
            _groups.clear()
            _spans.clear()
        _groups[phase, sizes, bits.data[lo : lo + n]] = codes, bits.at - began
        if n not in _spans:
            _spans.append(n)
    return codes


def split_size(size: int, bits: int) -> int:
    return (size + (1 << bits) - 1) >> bits


def read_image(bits: Reader, width: int, height: int, main: bool) -> np.ndarray:
    """An entropy-coded image as flat ARGB numbers."""
    cache_bits = bits.read(4) if bits.read(1) else 0
    tile_bits, tiles, groups = 0, None, 1
    if main and bits.read(1):
        tile_bits = bits.read(3) + 2
        tiles = (read_image(bits, split_size(width, tile_bits), split_size(height, tile_bits), False) >> 8) & 0xFFFF
        groups = int(tiles.max()) + 1
    sizes = (256 + 24 + (1 << cache_bits if cache_bits else 0), 256, 256, 256, 40)
    codes = [read_group(bits, sizes) for _ in range(groups)]
    if groups == 1 and not cache_bits and all(c.only is not None for c in codes[0][1:4]):
        found = read_single(bits, codes[0], width, width * height)
        if bits.at > 8 * len(bits.data):
            raise ValueError("the data ends too early")
        return found
    pixels = read_pixels(bits, codes, tiles.tolist() if tiles is not None else None, tile_bits, width, width * height, cache_bits)
    if bits.at > 8 * len(bits.data):
        raise ValueError("the data ends too early")
    return np.frombuffer(pixels, dtype=np.uint32).copy()


def far_of(code: int, width: int) -> int:
    """Distance in pixels of a distance code."""
    if code > 120:
        return code - 120
    dx, dy = NEAR[code - 1]
    return max(1, dx + dy * width)


def prefix_value(bits: Reader, code: int) -> int:
    if code < 4:
        return code + 1
    extra = (code - 2) >> 1
    return ((2 + (code & 1)) << extra) + bits.read(extra) + 1


def read_single(bits: Reader, codes: list[Prefix], width: int, total: int) -> np.ndarray:
    """The same loop where only green takes bits: runs of literals are read from the entries of all places of a slab."""
    green, red, blue, alpha, far = codes
    table = np.minimum(green.array, 0xFFFF).astype(np.uint16)  # entries are short, but for the one of no word
    slab = min(SLAB, 64 * total + 1024)
    out, entries = array("H"), array("H")
    add, data, far_table, far_mask = out.append, bits.data, far.table, far.mask
    base = pos = limit = 0
    while (left := total - len(out)) > 0:
        if pos >= limit:
            bits.at = base + pos if entries else bits.at
            if bits.at > 8 * len(bits.data):
                raise ValueError("the data ends too early")
            base, win = bits.windows(slab)
            entries = array("H")
            entries.frombytes(table[win & np.uint32(green.mask)].tobytes())
            pos, limit = bits.at - base, len(entries) - 160
        e = 0
        for _ in range(min(left, (limit - pos) // WORD + 1)):
            e = entries[pos]
            if e > 4095:
                break
            add(e)
            pos += e & 15
        if e > 4095:
            if e >> 4 >= 280:
                raise ValueError("a code word that the prefix code does not have")
            pos += e & 15
            lo = base + pos >> 3
            ahead = int.from_bytes(data[lo : lo + 12], "little") >> (base + pos & 7)  # all bits of the copy
            run = (e >> 4) - 255
            if run > 4:
                extra = (run - 3) >> 1
                run = ((2 + (run - 1 & 1)) << extra) + (ahead & ((1 << extra) - 1)) + 1
                ahead >>= extra
                pos += extra
            e = far_table[ahead & far_mask]
            if e == NONE:
                raise ValueError("a code word that the prefix code does not have")
            ahead >>= e & 15
            pos += e & 15
            d = (e >> 4) + 1
            if d > 4:
                extra = (d - 3) >> 1
                d = ((2 + (d - 1 & 1)) << extra) + (ahead & ((1 << extra) - 1)) + 1
                pos += extra
            d = d - 120 if d > 120 else far_of(d, width)
            at = len(out)
            if d > at or run > total - at:
                raise ValueError("a back-reference leaves the image")
            out.extend(out[at - d : at - d + run] if d >= run else (out[at - d :] * (run // d + 1))[:run])
    bits.at = base + pos
    return np.frombuffer(out, dtype=np.uint16).astype(np.uint32) >> np.uint32(4) << np.uint32(8) | np.uint32(alpha.only << 24 | red.only << 16 | blue.only)


def read_pixels(bits: Reader, codes: list[list[Prefix]], tiles: list[int] | None, tile_bits: int, width: int, total: int, cache_bits: int) -> array:
    """The loop over the symbols of an image."""
    out, cache = array("I", bytes(4 * total)), [0] * (1 << cache_bits)
    across, away = split_size(width, tile_bits), 32 - cache_bits
    parts = []
    for green, *rest, far in codes:
        fixed = [c.only for c in rest]
        same = None if None in fixed else fixed[2] << 24 | fixed[0] << 16 | fixed[1]  # red, blue and alpha that take no bits
        parts.append((green.table, green.mask, same, [(c.table, c.mask) for c in rest], far.table, far.mask))
    gt, gm, same, rest, ft, fm = parts[0]
    slab = min(SLAB, 64 * total + 1024)
    base, win = bits.windows(slab)
    win = win.tolist()
    pos = bits.at - base
    limit = len(win) - 160  # bits that one pixel or copy reads at most
    at = 0

    def number(code: int) -> int:
        nonlocal pos
        if code < 4:
            return code + 1
        extra = (code - 2) >> 1
        low = min(extra, WORD)
        value = win[pos] & ((1 << low) - 1)
        if extra > low:
            value |= (win[pos + low] & ((1 << extra - low) - 1)) << low
        pos += extra
        return ((2 + (code & 1)) << extra) + value + 1

    while at < total:
        if pos >= limit:
            bits.at = base + pos
            if bits.at > 8 * len(bits.data):
                raise ValueError("the data ends too early")
            base, win = bits.windows(slab)
            win = win.tolist()
            pos, limit = bits.at - base, len(win) - 160
        if tiles is not None:
            y, x = divmod(at, width)
            gt, gm, same, rest, ft, fm = parts[tiles[(y >> tile_bits) * across + (x >> tile_bits)]]
        e = gt[win[pos] & gm]
        pos += e & 15
        if e < 4096:  # a literal: green, and the other channels
            if same is not None:
                v = same | e >> 4 << 8
            else:
                v = e >> 4 << 8
                for (table, mask), up in zip(rest, (16, 0, 24), strict=True):
                    e = table[win[pos] & mask]
                    if e == NONE:
                        raise ValueError("a code word that the prefix code does not have")
                    pos += e & 15
                    v |= e >> 4 << up
            out[at] = v
            if cache_bits:
                cache[(HASH * v & 0xFFFFFFFF) >> away] = v
            at += 1
            continue
        if e == NONE:
            raise ValueError("a code word that the prefix code does not have")
        s = e >> 4
        if s < 280:
            run = number(s - 256)
            e = ft[win[pos] & fm]
            if e == NONE:
                raise ValueError("a code word that the prefix code does not have")
            pos += e & 15
            d = far_of(number(e >> 4), width)
            if d > at or at + run > total:
                raise ValueError("a back-reference leaves the image")
            got = out[at - d : at - d + run] if d >= run else (out[at - d : at] * (run // d + 1))[:run]
            out[at : at + run] = got
            if cache_bits:
                for v in got:
                    cache[(HASH * v & 0xFFFFFFFF) >> away] = v
            at += run
        else:
            out[at] = v = cache[s - 280]
            cache[(HASH * v & 0xFFFFFFFF) >> away] = v
            at += 1
    bits.at = base + pos
    return out


def channels(v: int) -> tuple[int, int, int, int]:
    return v >> 24, v >> 16 & 255, v >> 8 & 255, v & 255


def joined(parts) -> int:
    a, r, g, b = parts
    return a << 24 | r << 16 | g << 8 | b


def predictions(mode: int, left: np.ndarray, top: np.ndarray, right: np.ndarray, corner: np.ndarray) -> np.ndarray:
    """Values of predictor ``mode`` from the pixels left, above, above right and above left; rows of four channels, alpha first."""
    half = lambda a, b: (a + b) >> 1
    if mode in (0, 14, 15):
        return np.broadcast_to(np.array([255, 0, 0, 0], dtype=left.dtype), left.shape)
    if mode < 5:
        return (left, top, right, corner)[mode - 1]
    if mode == 11:
        nearer = np.abs(top - corner).sum(axis=1) < np.abs(left - corner).sum(axis=1)
        return np.where(nearer[:, None], left, top)
    if mode == 12:
        return np.clip(left + top - corner, 0, 255)
    if mode == 13:
        middle = half(left, top)
        return np.clip(middle + np.trunc((middle - corner) / 2).astype(left.dtype), 0, 255)
    return {
        5: lambda: half(half(left, right), top), 6: lambda: half(left, corner), 7: lambda: half(left, top), 8: lambda: half(corner, top),
        9: lambda: half(top, right), 10: lambda: half(half(left, corner), half(top, right)),
    }[mode]()


def predicted(mode: int, left: int, top: int, right: int, corner: int) -> int:
    """:func:`predictions` for one pixel."""
    return joined(int(x) for x in predictions(mode, *(np.array([channels(v)], dtype=np.int32) for v in (left, top, right, corner)))[0])


def by_channel(pixels: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(pixels, dtype=">u4").view(np.uint8).reshape(-1, 4).astype(np.int32)


def predict_pass(pixels: np.ndarray, width: int, height: int, modes: np.ndarray, bits: int, inverse: bool) -> np.ndarray:
    """Adds (inverse) or takes away the predictions; predictions always look at true pixels.

    A pixel needs those left of it and the three above it, so pixels of equal x + 2 y are
    independent of each other and are restored together.
    """
    given, across = by_channel(pixels), split_size(width, bits)
    kinds = (modes.astype(np.int64) >> 8) & 15
    out = given.copy()
    first = np.array([255, 0, 0, 0], dtype=np.int32)
    rows = np.arange(1, height) * width
    if inverse:
        out[:width] = (np.cumsum(given[:width], axis=0) + first) & 255
        out[rows] = (np.cumsum(given[rows], axis=0) + out[0]) & 255
        true = out
    else:
        out[1:width] = (given[1:width] - given[: width - 1]) & 255
        out[0] = (given[0] - first) & 255
        out[rows] = (given[rows] - given[rows - width]) & 255
        true = given

    def change(at: np.ndarray, kind: np.ndarray, sign: int) -> None:
        for mode in np.unique(kind):
            own = at[kind == mode]
            out[own] = (given[own] + sign * predictions(int(mode), true[own - 1], true[own - width], true[own - width + 1], true[own - width - 1])) & 255

    def places(y: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return y * width + x, kinds[(y >> bits) * across + (x >> bits)]

    if width > 1 and height > 1:
        if inverse:
            for t in range(3, width - 1 + 2 * (height - 1) + 1):
                y = np.arange(max(1, -(-(t - width + 1) // 2)), min(height - 1, (t - 1) // 2) + 1)
                change(*places(y, t - 2 * y), 1)
        else:
            y, x = np.divmod(np.arange(width, width * height), width)
            change(*places(y[x > 0], x[x > 0]), -1)
    return out.astype(np.uint8).view(">u4").ravel().astype(np.uint32)


def cross_pass(pixels: np.ndarray, width: int, height: int, table: np.ndarray, bits: int, inverse: bool) -> np.ndarray:
    """Cross-colour transform: red gets a share of green, blue one of green and one of red."""
    y, x = np.divmod(np.arange(len(pixels)), width)
    t = table[(y >> bits) * split_size(width, bits) + (x >> bits)]
    signed = lambda v: ((v & 255) ^ 128).astype(np.int32) - 128
    share = lambda a, b: (signed(a) * signed(b)) >> 5
    red, green, blue = pixels >> 16 & 255, pixels >> 8 & 255, pixels & 255
    if inverse:
        new = (red.astype(np.int32) + share(t, green)) & 255
        blue = (blue.astype(np.int32) + share(t >> 8, green) + share(t >> 16, new.astype(np.uint32))) & 255
    else:
        new = (red.astype(np.int32) - share(t, green)) & 255
        blue = (blue.astype(np.int32) - share(t >> 8, green) - share(t >> 16, red)) & 255
    return (pixels & 0xFF00FF00) | new.astype(np.uint32) << 16 | blue.astype(np.uint32)


def green_pass(pixels: np.ndarray, sign: int) -> np.ndarray:
    green = (pixels >> 8 & 255).astype(np.int64)
    red, blue = (pixels >> 16 & 255) + sign * green & 255, (pixels & 255) + sign * green & 255
    return (pixels & 0xFF00FF00) | red.astype(np.uint32) << 16 | blue.astype(np.uint32)


def bundle_bits(colours: int) -> int:
    return 3 if colours <= 2 else 2 if colours <= 4 else 1 if colours <= 16 else 0


def decode(data: bytes) -> np.ndarray:
    """Pixels of a lossless WebP file, as a height x width array of ARGB numbers."""
    if data[:4] != b"RIFF" or data[8:16] != b"WEBPVP8L" or len(data) < 26 or data[20] != 0x2F:
        raise ValueError("not a simple lossless WebP file")
    bits = Reader(data[21 : 20 + struct.unpack("<I", data[16:20])[0]])
    width, height, _, version = bits.read(14) + 1, bits.read(14) + 1, bits.read(1), bits.read(3)
    if version:
        raise ValueError("unknown version of the lossless format")
    undo, w = [], width
    while bits.read(1):
        kind = bits.read(2)
        if kind in (PREDICTOR, CROSS_COLOUR):
            size = bits.read(3) + 2
            undo.append((kind, w, size, read_image(bits, split_size(w, size), split_size(height, size), False)))
        elif kind == PALETTE:
            n = bits.read(8) + 1
            steps = read_image(bits, n, 1, False).view(np.uint8).reshape(n, 4)
            colours = np.cumsum(steps, axis=0, dtype=np.uint8).view(np.uint32).ravel()
            undo.append((kind, w, bundle_bits(n), colours))
            w = split_size(w, bundle_bits(n))
        else:
            undo.append((kind, w, 0, None))
    pixels = read_image(bits, w, height, True)
    for kind, w, size, table in reversed(undo):
        if kind == PREDICTOR:
            pixels = predict_pass(pixels, w, height, table, size, True)
        elif kind == CROSS_COLOUR:
            pixels = cross_pass(pixels, w, height, table, size, True)
        elif kind == SUBTRACT_GREEN:
            pixels = green_pass(pixels, 1)
        else:
            each = 8 >> size
            index = (pixels >> 8 & 255).reshape(height, -1)
            index = (index[:, :, None] >> (np.arange(1 << size, dtype=np.uint32) * each)) & ((1 << each) - 1)
            index = index.reshape(height, -1)[:, :w].ravel()
            pixels = np.where(index < len(table), table[np.minimum(index, len(table) - 1)], 0).astype(np.uint32)
    return pixels.reshape(height, width)


class Writer:
    def __init__(self):
        self.values: list[int] = []
        self.sizes: list[int] = []
        self.parts: list[tuple[np.ndarray, np.ndarray]] = []

    def write(self, value: int, n: int) -> None:
        self.values.append(value)
        self.sizes.append(n)

    def extend(self, values: np.ndarray, sizes: np.ndarray) -> None:
        self.parts += [(np.array(self.values, dtype=np.int64), np.array(self.sizes, dtype=np.int64)), (values, sizes)]
        self.values, self.sizes = [], []

    def getvalue(self) -> bytes:
        self.extend(np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64))
        values, sizes = (np.concatenate(x) for x in zip(*self.parts, strict=True))
        if not len(sizes):
            return b""
        ends = np.cumsum(sizes)
        place = ends - sizes
        word, total = place >> 5, int(ends[-1])
        moved = values.astype(np.uint64) << (place & 31).astype(np.uint64)  # over two words of 32 bits at most
        low, high = (np.bincount(word, x, minlength=(total >> 5) + 2) for x in (moved & np.uint64(0xFFFFFFFF), moved >> np.uint64(32)))
        low[1:] += high[:-1]  # no two values share a bit, so the sums stay below 32 bits, and exact
        return low.astype("<u4").tobytes()[: total + 7 >> 3]


def code_lengths(counts: list[int], most: int) -> list[int]:
    """Huffman code lengths of at most ``most`` bits; counts are flattened until they fit."""
    lengths = [0] * len(counts)
    symbols = [s for s, n in enumerate(counts) if n] or [0]
    many = [counts[s] for s in symbols]
    if len(symbols) == 1:
        lengths[symbols[0]] = 1
        return lengths
    while True:
        heap = [(n, i) for i, n in enumerate(many)]
        heapq.heapify(heap)
        above = [0] * (2 * len(many) - 1)
        for new in range(len(many), 2 * len(many) - 1):
            n, a = heapq.heappop(heap)
            m, b = heap[0]
            above[a] = above[b] = new
            heapq.heapreplace(heap, (n + m, new))
        depth = [0] * len(above)
        for i in range(len(above) - 2, -1, -1):
            depth[i] = depth[above[i]] + 1
        if max(depth[: len(many)]) <= most:
            for s, n in zip(symbols, depth, strict=False):
                lengths[s] = n
            return lengths
        many = [n // 2 + 1 for n in many]


def code_words(lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(bits in the order of the stream, how many) of each symbol's word; the only symbol of a code has no bits."""
    words, sizes = np.zeros(len(lengths), dtype=np.int64), np.array(lengths, dtype=np.int64)
    used = np.flatnonzero(sizes)
    if len(used) < 2:
        return words, np.zeros_like(sizes)
    order = used[np.argsort(sizes[used], kind="stable")]
    n = sizes[order]
    share = 1 << (WORD - n)
    words[order] = REVERSED[np.cumsum(share) - share] & ((1 << n) - 1)
    return words, sizes


def write_prefix(bits: Writer, lengths: list[int]) -> None:
    used = [s for s, n in enumerate(lengths) if n]
    if len(used) == 1 and used[0] < 256:
        bits.write(0b101 if used[0] > 1 else 0b001, 3)
        bits.write(used[0], 8 if used[0] > 1 else 1)
        return
    sizes = np.array(lengths)
    turns = np.flatnonzero(sizes[1:] != sizes[:-1]) + 1
    runs = []
    for lo, hi, v in zip([0, *turns.tolist()], [*turns.tolist(), len(lengths)], sizes[[0, *turns]].tolist(), strict=True):
        left = hi - lo
        if v:
            runs.append((v, 0, 0))
            left -= 1
        while left >= 3:
            run = min(left, 6 if v else 138)
            runs.append((16, run - 3, 2) if v else (18, run - 11, 7) if run >= 11 else (17, run - 3, 3))
            left -= run
        runs += [(v, 0, 0)] * left
    many = [0] * 19
    for k, _, _ in runs:
        many[k] += 1
    of_lengths = code_lengths(many, 7)
    if sum(map(bool, of_lengths)) == 1:  # one code word of no bits would say nothing about the length of the alphabet
        of_lengths[next(k for k in (0, 8) if not of_lengths[k])] = 1
    words, sizes = (x.tolist() for x in code_words(np.array(of_lengths)))
    n = max(4, max(i for i, k in enumerate(LENGTH_ORDER) if of_lengths[k]) + 1)
    bits.write(0, 1)
    bits.write(n - 4, 4)
    for k in LENGTH_ORDER[:n]:
        bits.write(of_lengths[k], 3)
    bits.write(0, 1)
    for k, extra, size in runs:
        bits.write(words[k], sizes[k])
        bits.write(extra, size)


def prefix_split(value: int) -> tuple[int, int, int]:
    """(code, number of extra bits, extra bits) of a length or distance."""
    if value <= 4:
        return value - 1, 0, 0
    v = value - 1
    top = v.bit_length() - 1
    second = v >> (top - 1) & 1
    return 2 * top + second, top - 1, v & ((1 << (top - 1)) - 1)


@dataclass
class Options:
    transforms: list[tuple] = field(default_factory=list)  # (PREDICTOR, bits, modes), (CROSS_COLOUR, bits, table), (SUBTRACT_GREEN,), (PALETTE,)
    cache_bits: int = 0
    back_references: bool = False
    tile_bits: int = 0  # over 0: two meta prefix groups in a chequered pattern


def tokens_of(pixels: list[int], width: int, cache_bits: int, back: bool) -> list[tuple]:
    """("lit", v), ("cache", i) or ("copy", run, distance code) for an image, with the pixel each begins at."""
    out, cache, seen, at = [], [None] * (1 << cache_bits), {}, 0
    codes = {}
    for k, (dx, dy) in reversed(list(enumerate(NEAR))):
        if dx + dy * width >= 1:
            codes[dx + dy * width] = k + 1
    while at < len(pixels):
        run, src = 0, seen.get(tuple(pixels[at : at + 3])) if back else None
        if src is not None:
            while at + run < len(pixels) and run < 4096 and pixels[src + run] == pixels[at + run]:
                run += 1
        slot = (HASH * pixels[at] & 0xFFFFFFFF) >> (32 - cache_bits) if cache_bits else None
        if run >= 3:
            out.append(("copy", at, run, codes.get(at - src, at - src + 120)))
        elif cache_bits and cache[slot] == pixels[at]:
            out.append(("cache", at, slot))
        else:
            out.append(("lit", at, pixels[at]))
        for k in range(at, at + max(1, run if run >= 3 else 1)):
            seen[tuple(pixels[k : k + 3])] = k
            if cache_bits:
                cache[(HASH * pixels[k] & 0xFFFFFFFF) >> (32 - cache_bits)] = pixels[k]
        at += run if run >= 3 else 1
    return out


def write_image(bits: Writer, pixels: np.ndarray, width: int, main: bool, options: Options) -> None:
    cache_bits = options.cache_bits if main else 0
    bits.write(1 if cache_bits else 0, 1)
    if cache_bits:
        bits.write(cache_bits, 4)
    height, tile_bits = len(pixels) // width, options.tile_bits if main else 0
    across = split_size(width, tile_bits)
    if main:
        bits.write(1 if tile_bits else 0, 1)
    groups = 1
    if tile_bits:
        bits.write(tile_bits - 2, 3)
        rows = np.arange(split_size(height, tile_bits))[:, None] + np.arange(across)[None, :]
        tiles = (rows & 1).ravel().astype(np.uint32)
        groups = int(tiles.max()) + 1
        write_image(bits, tiles << 8 | np.uint32(0xFF000000), across, False, Options())
    found = tokens_of(pixels.tolist(), width, cache_bits, options.back_references and main)
    group_of = lambda at: int(tiles[(at // width >> tile_bits) * across + (at % width >> tile_bits)]) if tile_bits else 0
    alphabets = (280 + (1 << cache_bits if cache_bits else 0), 256, 256, 256, 40)
    counts = [[[0] * n for n in alphabets] for _ in range(groups)]
    for kind, at, *v in found:
        c = counts[group_of(at)]
        if kind == "lit":
            a, r, g, b = channels(v[0])
            for k, s in enumerate((g, r, b, a)):
                c[k][s] += 1
        elif kind == "cache":
            c[0][280 + v[0]] += 1
        else:
            c[0][256 + prefix_split(v[0])[0]] += 1
            c[4][prefix_split(v[1])[0]] += 1
    words = []
    for c in counts:
        own = []
        for k in range(5):
            lengths = code_lengths(c[k], WORD)
            write_prefix(bits, lengths)
            own.append(list(zip(*(x.tolist() for x in code_words(np.array(lengths))), strict=True)))
        words.append(own)
    for kind, at, *v in found:
        w = words[group_of(at)]
        if kind == "lit":
            a, r, g, b = channels(v[0])
            for k, s in enumerate((g, r, b, a)):
                bits.write(*w[k][s])
        elif kind == "cache":
            bits.write(*w[0][280 + v[0]])
        else:
            for k, base, value in ((0, 256, v[0]), (4, 0, v[1])):
                code, size, extra = prefix_split(value)
                bits.write(*w[k][base + code])
                bits.write(extra, size)


def riff(stream: bytes) -> bytes:
    chunk = b"\x2f" + stream
    chunk = b"VP8L" + struct.pack("<I", len(chunk)) + chunk + b"\0" * (len(chunk) & 1)
    return b"RIFF" + struct.pack("<I", 4 + len(chunk)) + b"WEBP" + chunk


def encode(image: np.ndarray, options: Options | None = None) -> bytes:
    """A lossless WebP file of a height x width array of ARGB numbers, with the features asked for."""
    options = options or Options()
    height, width = image.shape
    bits, pixels, w = Writer(), image.astype(np.uint32).ravel(), width
    for value, n in ((width - 1, 14), (height - 1, 14), (1, 1), (0, 3)):
        bits.write(value, n)
    for kind, *v in options.transforms:
        bits.write(1, 1)
        bits.write(kind, 2)
        if kind in (PREDICTOR, CROSS_COLOUR):
            size, table = v
            table = np.asarray(table, dtype=np.uint32)
            bits.write(size - 2, 3)
            write_image(bits, table, split_size(w, size), False, Options())
            pixels = (predict_pass if kind == PREDICTOR else cross_pass)(pixels, w, height, table, size, False)
        elif kind == SUBTRACT_GREEN:
            pixels = green_pass(pixels, -1)
        else:
            colours, index = np.unique(pixels, return_inverse=True)
            size = bundle_bits(len(colours))
            bits.write(len(colours) - 1, 8)
            steps = np.diff(colours.view(np.uint8).reshape(-1, 4), axis=0, prepend=np.zeros((1, 4), np.uint8))
            write_image(bits, np.ascontiguousarray(steps).view(np.uint32).ravel(), len(colours), False, Options())
            rows = np.zeros((height, split_size(w, size) << size), dtype=np.uint32)
            rows[:, :w] = index.reshape(height, w)
            w = split_size(w, size)
            packed = (rows.reshape(height, w, 1 << size) << (np.arange(1 << size, dtype=np.uint32) * (8 >> size))).sum(axis=2, dtype=np.uint32)
            pixels = (packed << 8 | np.uint32(0xFF000000)).ravel()
    bits.write(0, 1)
    write_image(bits, pixels, w, True, options)
    return riff(bits.getvalue())


SIDE = 64  # pixels in a row of a byte payload
MOST = SIDE * MAX_SIDE  # bytes of a payload in one image
LEAST = 8  # bytes of the shortest copy
SPREAD, PLACES = np.uint64(0x9E3779B97F4A7C15), np.uint64(MOST - 1)
FARTHEST = (1 << 20) - 121
LONGEST = 11  # bits of a word, which keeps the decoder's tables small


def copies(data: np.ndarray) -> list[tuple[int, int, int]]:
    """(place, length, distance) of copies that do not overlap, from the last place where the same eight bytes began."""
    if len(data) <= LEAST:
        return []
    keys = data.astype(np.uint64)
    for step in (1, 2, 4):  # two, four, eight bytes from each place on
        keys = keys[:-step] | keys[step:] << np.uint64(8 * step)
    # hashes with the places in their low bits are sorted faster than places by key; a rare collision hides a copy, no more
    mixed = np.sort(keys * SPREAD & ~PLACES | np.arange(len(keys), dtype=np.uint64))
    order = (mixed & PLACES).astype(np.int64)
    sorted_keys = keys[order]
    again = sorted_keys[1:] == sorted_keys[:-1]
    back = np.zeros(len(keys) + 1, dtype=np.int64)
    back[order[1:][again]] = (order[1:] - order[:-1])[again]
    back[back > FARTHEST] = 0
    turns = np.flatnonzero(np.diff(back)) + 1
    starts, ends = np.concatenate([[0], turns]), np.concatenate([turns, [len(back)]])
    some = back[starts] > 0
    out, at = [], 0
    for lo, hi, d in zip(starts[some].tolist(), ends[some].tolist(), back[starts[some]].tolist(), strict=True):
        lo = max(lo, at)
        if lo < hi:  # the bytes from each place before hi match, eight at least
            at = hi + LEAST - 1
            out += [(k, min(4096, at - k), d) for k in range(lo, at, 4096)]
    return out


@cache
def distance_codes(width: int) -> np.ndarray:
    """Distance code of each distance that the map of near pixels has, 0 for the others."""
    codes = np.zeros(8 * width + 9, dtype=np.int64)
    for k, (dx, dy) in reversed(list(enumerate(NEAR))):
        if dx + dy * width >= 1:
            codes[dx + dy * width] = k + 1
    return codes


def prefix_splits(values: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """:func:`prefix_split` of many values."""
    v = np.maximum(values - 1, 1)
    top = np.frexp(v.astype(float))[1] - 1
    size = np.where(values <= 4, 0, top - 1)
    code = np.where(values <= 4, values - 1, 2 * top + (v >> np.maximum(top - 1, 0) & 1))
    return code, size, np.where(values <= 4, 0, v & ((1 << np.maximum(size, 0)) - 1))


SHORT = 1 << 13  # bytes of a payload up to which codes of its own would not pay
# Bytes of text from the most common on; what follows is rarer.
COMMON = b" etaoinsrhldcumfpgwybvkxjqz.,0123456789\n-'\0"


@cache
def shared_codes() -> tuple[tuple[np.ndarray, np.ndarray], list[tuple[np.ndarray, np.ndarray]]]:
    """(bits of the section, words of green and of distances) of the codes of short payloads, which suit text of any kind."""
    green = [2] * 256 + [512 >> k // 4 for k in range(24)]
    for k in (*range(65, 91), *range(128, 192), 195):  # capitals, and bytes of letters beyond ASCII
        green[k] = 30
    for rank, b in enumerate(COMMON):
        green[b] = int(4096 * 0.9**rank)
    bits, words = Writer(), []
    for counts in (green, None, None, None, [1 + 4 * k for k in range(24)] + [16] * 16):
        if counts is None:
            bits.write(0b0001, 4)  # one symbol, zero
            continue
        lengths = code_lengths(counts, WORD)
        write_prefix(bits, lengths)
        words.append(code_words(np.array(lengths)))
    return (np.array(bits.values), np.array(bits.sizes)), words


def write_green(bits: Writer, data: np.ndarray, width: int, main: bool, shared: bool = False) -> None:
    """An image whose pixels differ in green only: literals and, in a main image, copies."""
    bits.write(0, 2 if main else 1)  # no colour cache, and one group of prefix codes
    found = np.array(copies(data) if main else [], dtype=np.int64).reshape(-1, 3)
    inside = np.zeros(len(data) + 1, dtype=np.int64)
    inside[found[:, 0]] += 1
    inside[found[:, 0] + found[:, 1]] -= 1
    places = np.flatnonzero(np.cumsum(inside[:-1]) == 0)
    plain = data[places]
    near, far = distance_codes(width), found[:, 2]
    coded = np.where(far < len(near), near[np.minimum(far, len(near) - 1)], 0)
    coded = np.where(coded > 0, coded, far + 120)
    splits = prefix_splits(np.concatenate([found[:, 1], coded])) if len(found) else np.zeros((3, 0), dtype=np.int64)
    (run_code, run_size, run_extra), (far_code, far_size, far_extra) = zip(*((x[: len(found)], x[len(found) :]) for x in splits), strict=True)
    words = []
    if shared:
        section, words = shared_codes()
        bits.extend(*section)
    green = None if shared else np.concatenate([np.bincount(plain, minlength=256), np.bincount(run_code, minlength=24)])
    for counts in () if shared else (green, None, None, None, np.bincount(far_code, minlength=40)):
        if counts is None:
            bits.write(0b0001, 4)  # one symbol, zero
            continue
        lengths = code_lengths(counts.tolist(), LONGEST)
        write_prefix(bits, lengths)
        words.append(code_words(np.array(lengths)))
    (green_word, green_size), (far_word, far_width) = words
    values, sizes = green_word[plain], green_size[plain]
    if len(found):  # a literal takes one entry, a copy four
        entries = np.zeros(len(data), dtype=np.int64)
        entries[places] = 1
        entries[found[:, 0]] = 4
        first = np.cumsum(entries) - entries
        out = np.empty((2, len(places) + 4 * len(found)), dtype=np.int64)
        out[:, first[places]] = values, sizes
        starts = first[found[:, 0]]
        for k, part in enumerate(((green_word[256 + run_code], green_size[256 + run_code]), (run_extra, run_size), (far_word[far_code], far_width[far_code]), (far_extra, far_size))):
            out[:, starts + k] = part
        values, sizes = out
    bits.extend(values, sizes)


def encode_bytes(payload: bytes) -> bytes:
    """A file of one image, ``SIDE`` pixels wide, whose green channel holds the payload."""
    data = np.frombuffer(payload, np.uint8)
    height = len(data) // SIDE
    if len(data) != SIDE * height or not 0 < len(data) <= MOST:
        raise ValueError("the payload does not fill an image")
    bits = Writer()
    for value, n in ((SIDE - 1, 14), (height - 1, 14), (1, 1), (0, 3)):
        bits.write(value, n)
    used = np.bincount(data, minlength=256) > 0
    colours, size = np.flatnonzero(used), 0
    if len(colours) <= 16:
        bits.write(1 | PALETTE << 1, 3)
        bits.write(len(colours) - 1, 8)
        write_green(bits, np.diff(colours, prepend=0), len(colours), False)
        size = bundle_bits(len(colours))
        rows = (np.cumsum(used) - 1)[data].reshape(height, SIDE >> size, 1 << size)
        data = (rows << (np.arange(1 << size) * (8 >> size))).sum(axis=2).astype(np.uint8).ravel()
    bits.write(0, 1)
    write_green(bits, data, SIDE >> size, True, size == 0 and len(data) <= SHORT)
    return riff(bits.getvalue())


def encode_payload(payload: bytes) -> bytes:
    """As many files, one after the other, as the payload needs."""
    return b"".join(encode_bytes(payload[lo : lo + MOST]) for lo in range(0, len(payload), MOST))


def decode_all(data: bytes) -> np.ndarray:
    """Pixels of files one after the other, all of one width, as rows of one image."""
    images, at = [], 0
    while at < len(data) or not at:
        if len(data) < at + 8:
            raise ValueError("not a simple lossless WebP file")
        size = 8 + struct.unpack("<I", data[at + 4 : at + 8])[0]
        images.append(decode(data[at : at + size]))
        at += size
    if len({i.shape[1] for i in images}) > 1:
        raise ValueError("images of several widths")
    return images[0] if len(images) == 1 else np.concatenate(images)


def payload_of(pixels: np.ndarray) -> bytes:
    """The bytes that :func:`encode_payload` put into the pixels."""
    return (pixels >> 8).astype(np.uint8).tobytes()
