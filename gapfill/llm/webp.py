"""Lossless WebP: a whole decoder, an encoder, and media columns stored through them.

`decode` reads the container and the lossless bit stream: prefix codes (simple and coded, one set or several by blocks),
literals, back-references with the two-dimensional distance codes, the colour cache, and the inverse predictor, cross-colour,
subtract-green and palette transforms. It returns the pixels as an array (height, width, 4) of R, G, B, A.

`encode` writes any of these features on request. `stored_images` writes bytes as pixels, four a pixel, in images of at most
4,096 pixels, each with the prefix codes of its own values and whichever of subtract-green, palette with back-references or
codes of eight bits makes it smaller. `decode_all` reads such images in step: the next value of every image by one look-up in
arrays, so that the number of Python steps is that of the largest image; images with references, cache or several sets of codes are
read one after the other. `store` writes one image in codes of eight bits.

Defined results of the media columns: a null or empty text is one block of 64 zero bytes; equal texts have equal values;
an empty table gives no rows; extra columns take no part; texts of any length are stored whole, the images of a text one after the other.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from functools import cache, cached_property
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gapfill.llm.common import map_in_arrow, table

# Fixed values of the format.
SIGNATURE = 0x2F
LENGTH_CODE_ORDER = (17, 18, 0, 1, 2, 3, 4, 5, 16, 6, 7, 8, 9, 10, 11, 12, 13, 14, 15)
CACHE_MULTIPLIER = 0x1E35A7BD
PREDICTOR, CROSS_COLOUR, SUBTRACT_GREEN, PALETTE = 0, 1, 2, 3
MOST_SIDE = 1 << 14
OPAQUE_BLACK = np.array([0, 0, 0, 255], np.uint8)  # R, G, B, A


def near_offsets() -> list[tuple[int, int]]:
    """(dx, dy) of the 120 short distance codes: earlier pixels around the current one, nearest first."""
    around = [(dx, dy) for dy in range(8) for dx in range(-7, 9) if dy or dx > 0]
    return sorted(around, key=lambda p: (p[0] ** 2 + p[1] ** 2, abs(p[0]), p[0] < 0))


class BitReader:
    def __init__(self, data: bytes):
        self.data, self.at = data, 0  # `at` counts bits

    def read(self, n: int) -> int:
        first, end = self.at >> 3, (self.at + n + 7) >> 3
        if end > len(self.data):
            raise ValueError("the stream ends early")
        value = int.from_bytes(self.data[first:end], "little") >> (self.at & 7)
        self.at += n
        return value & ((1 << n) - 1)


@cache
def _bits_reversed(n: int) -> np.ndarray:
    """All numbers of n bits with their bits in the opposite order."""
    out = np.zeros(1, np.int64)
    for _ in range(n):
        out = np.concatenate([2 * out, 2 * out + 1])
    return out


class PrefixCode:
    """A canonical prefix code; a single symbol takes no bits."""

    def __init__(self, lengths):
        lengths = np.asarray(lengths, dtype=np.int64)
        used = np.flatnonzero(lengths)
        self.single = int(used[0]) if len(used) == 1 else None
        self.flat = self.most = 0
        if self.single is not None:
            return
        self.most = int(lengths.max())
        self.order = used[np.argsort(lengths[used], kind="stable")]
        self.lengths = lengths[self.order]
        self.shares = 1 << (self.most - self.lengths)  # of all words of `most` bits, those that begin with the code
        if not len(used) or self.shares.sum() != 1 << self.most:
            raise ValueError("a prefix code is over- or underfull")
        if np.array_equal(self.order, np.arange(1 << self.most)):
            self.flat = self.most  # every value below 2^n has n bits, in order

    @cached_property
    def words(self) -> np.ndarray:
        """The code of each symbol of `order`, most significant bit first."""
        return (np.cumsum(self.shares) - self.shares) // self.shares

    @cached_property
    def codes(self) -> dict[int, tuple[int, int]]:
        return dict(zip(self.order.tolist(), zip(self.lengths.tolist(), self.words.tolist(), strict=True), strict=True))

    @cached_property
    def lookup(self) -> np.ndarray:
        """By the next `most` bits of a stream: the symbol, times 16, and the length of its code."""
        if self.single is not None:
            return np.array([self.single << 4], np.uint16)
        return np.repeat((self.order << 4 | self.lengths).astype(np.uint16), self.shares)[_bits_reversed(self.most)]

    def read(self, bits: BitReader) -> int:
        if self.single is not None:
            return self.single
        first = bits.at >> 3
        ahead = int.from_bytes(bits.data[first : first + 3], "little") >> (bits.at & 7)
        found = self.lookup.item(ahead & ((1 << self.most) - 1))
        bits.at += found & 15
        if bits.at > 8 * len(bits.data):
            raise ValueError("the stream ends early")
        return found >> 4


#: Codes by the alphabet and first bits they were read from, with all their bits; most streams of a corpus begin alike.
_KNOWN_CODES: dict[tuple[int, int], list[tuple[int, int, PrefixCode]]] = {}
PEEK_BITS, KEY_BITS, MOST_KNOWN = 1024, 48, 256


def read_code(bits: BitReader, size: int) -> PrefixCode:
    first = bits.at
    ahead = int.from_bytes(bits.data[first >> 3 : (first + PEEK_BITS + 7) >> 3], "little") >> (first & 7)
    start = ahead & ((1 << KEY_BITS) - 1)
    # codes that end before the alphabet does are the same for all channels
    for key in ((size, start), (0, start))[: 2 if size >= 256 else 1]:
        for value, n, code in _KNOWN_CODES.get(key, ()):
            if ahead & ((1 << n) - 1) == value and first + n <= 8 * len(bits.data):
                bits.at += n
                return code
    code, reach = parse_code(bits, size)
    n = bits.at - first
    key = 0 if reach < 256 <= size else size, start
    if KEY_BITS <= n <= PEEK_BITS:
        if len(_KNOWN_CODES) >= MOST_KNOWN:
            _KNOWN_CODES.clear()
        _KNOWN_CODES.setdefault(key, [])[8:] = []
        _KNOWN_CODES[key].append((ahead & ((1 << n) - 1), n, code))
    return code


def parse_code(bits: BitReader, size: int) -> tuple[PrefixCode, int]:
    """The code, and the symbol at which its description ends."""
    lengths = [0] * size
    if bits.read(1):
        two = bits.read(1)
        first = bits.read(8 if bits.read(1) else 1)
        symbols = [first, bits.read(8)] if two else [first]
        for s in symbols:
            if s >= size:
                raise ValueError("a symbol is out of range")
            lengths[s] = 1
        return PrefixCode(lengths), size
    inner = [0] * 19
    for k in range(4 + bits.read(4)):
        inner[LENGTH_CODE_ORDER[k]] = bits.read(3)
    code = PrefixCode(inner)
    left = size
    if bits.read(1):
        n = 2 + 2 * bits.read(3)
        left = 2 + bits.read(n)
    at, last = 0, 8
    while at < size and left:
        left -= 1
        s = code.read(bits)
        if s < 16:
            lengths[at] = s
            at += 1
            last = s or last
            continue
        base, extra, value = {16: (3, 2, last), 17: (3, 3, 0), 18: (11, 7, 0)}[s]
        run = base + bits.read(extra)
        if at + run > size:
            raise ValueError("a run of code lengths is too long")
        lengths[at : at + run] = [value] * run
        at += run
    return PrefixCode(lengths), at


def _amount(bits: BitReader, symbol: int) -> int:
    """The length or distance that a symbol and its extra bits stand for."""
    if symbol < 4:
        return symbol + 1
    extra = (symbol - 2) >> 1
    return ((2 + (symbol & 1)) << extra) + bits.read(extra) + 1


_REVERSED = np.packbits(np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1)[:, ::-1], axis=1)[:, 0]


def _flat_pixels(bits: BitReader, codes, n: int) -> np.ndarray | None:
    """Pixels whose channels all have eight bits or none, by array operations; None if others may occur."""
    if any(c.single is None and c.flat != 8 for c in codes[:4]) or (codes[0].single or 0) > 255:
        return None
    coded = [k for k in range(4) if codes[k].single is None]
    out = np.empty((n, 4), np.uint8)  # green, red, blue, alpha, as in the stream
    for k in range(4):
        if codes[k].single is not None:
            out[:, k] = codes[k].single
    if coded:
        size = n * len(coded)
        first, shift = bits.at >> 3, bits.at & 7
        raw = np.frombuffer(bits.data, np.uint8, min(size + 1, len(bits.data) - first), first)
        if len(raw) < size + bool(shift):
            raise ValueError("the stream ends early")
        if shift:
            raw = (raw[:size] >> np.uint8(shift)) | (raw[1 : size + 1] << np.uint8(8 - shift))
        out[:, coded] = _REVERSED[raw[:size]].reshape(n, len(coded))
        bits.at += 8 * size
    return out


def read_pixels(bits: BitReader, width: int, height: int, top: bool) -> np.ndarray:
    """(height, width, 4) R, G, B, A of one entropy-coded image."""
    cache_bits = bits.read(4) if bits.read(1) else 0
    if cache_bits > 11:
        raise ValueError("the colour cache is too large")
    blocks, block_bits, across = None, 0, 0
    if top and bits.read(1):
        block_bits = 2 + bits.read(3)
        across = (width + (1 << block_bits) - 1) >> block_bits
        down = (height + (1 << block_bits) - 1) >> block_bits
        which = read_pixels(bits, across, down, False)
        blocks = which[..., 0].astype(int) << 8 | which[..., 1]
    groups = [[read_code(bits, 280 + (1 << cache_bits if cache_bits else 0))] + [read_code(bits, 256) for _ in range(3)] + [read_code(bits, 40)] for _ in range(1 + (int(blocks.max()) if blocks is not None else 0))]
    n = width * height
    if len(groups) == 1 and not cache_bits and (fast := _flat_pixels(bits, groups[0], n)) is not None:
        return fast[:, [1, 0, 2, 3]].reshape(height, width, 4)
    argb = [0] * n
    cache = [0] * (1 << cache_bits)
    near = near_offsets()
    at = cached = 0
    while at < n:
        codes = groups[blocks[at // width >> block_bits, at % width >> block_bits]] if blocks is not None else groups[0]
        s = codes[0].read(bits)
        if s < 256:
            red, blue, alpha = (c.read(bits) for c in codes[1:4])
            argb[at] = alpha << 24 | red << 16 | s << 8 | blue
            at += 1
        elif s < 280:
            run = _amount(bits, s - 256)
            far = _amount(bits, codes[4].read(bits))
            if far > 120:
                far -= 120
            else:
                dx, dy = near[far - 1]
                far = max(1, dx + dy * width)
            if far > at or at + run > n:
                raise ValueError("a back-reference leaves the image")
            for _ in range(run):
                argb[at] = argb[at - far]
                at += 1
        else:
            while cached < at:
                cache[(CACHE_MULTIPLIER * argb[cached] & 0xFFFFFFFF) >> (32 - cache_bits)] = argb[cached]
                cached += 1
            argb[at] = cache[s - 280]
            at += 1
    return np.array(argb, dtype="<u4").view(np.uint8).reshape(height, width, 4)[..., [2, 1, 0, 3]]


def _average(a, b):
    return (a + b) >> 1


def predict(mode: int, left, top, top_right, top_left):
    """The predicted pixel from its neighbours, as integer arrays of four channels."""
    if mode == 0 or mode > 13:
        return OPAQUE_BLACK.astype(int)
    if mode <= 4:
        return (left, top, top_right, top_left)[mode - 1]
    if mode == 5:
        return _average(_average(left, top_right), top)
    if mode <= 7:
        return _average(left, top_left if mode == 6 else top)
    if mode <= 9:
        return _average(top, top_left if mode == 8 else top_right)
    if mode == 10:
        return _average(_average(left, top_left), _average(top, top_right))
    if mode == 11:  # whichever of left and top lies nearer to left + top - top_left
        to_left, to_top = int(np.abs(top - top_left).sum()), int(np.abs(left - top_left).sum())
        return left if to_left < to_top else top
    if mode == 12:
        return np.clip(left + top - top_left, 0, 255)
    middle = _average(left, top)
    step = middle - top_left
    return np.clip(middle + np.where(step < 0, -(-step >> 1), step >> 1), 0, 255)


def _neighbours(px: np.ndarray, x: int, y: int):
    h, w, _ = px.shape
    right = px[y - 1, x + 1] if x + 1 < w else px[y, 0]
    return px[y, x - 1], px[y - 1, x], right, px[y - 1, x - 1]


def predictor(px: np.ndarray, modes: np.ndarray, bits: int, inverse: bool) -> np.ndarray:
    """Adds (inverse) or takes away the prediction of every pixel; `modes` has one for each block."""
    h, w, _ = px.shape
    known = px.astype(int)
    out = known if inverse else known.copy()
    for y in range(h):
        for x in range(w):
            if x == 0 and y == 0:
                p = OPAQUE_BLACK.astype(int)
            elif y == 0:
                p = known[0, x - 1]
            elif x == 0:
                p = known[y - 1, 0]
            else:
                p = predict(int(modes[y >> bits, x >> bits]), *_neighbours(known, x, y))
            out[y, x] = (px[y, x].astype(int) + (p if inverse else -p)) & 255
    return out.astype(np.uint8)


def cross_colour(px: np.ndarray, elements: np.ndarray, bits: int, inverse: bool) -> np.ndarray:
    """`elements` (rows, columns, 3): green to red, green to blue, red to blue of each block."""
    h, w, _ = px.shape
    e = np.repeat(np.repeat(elements, 1 << bits, axis=0), 1 << bits, axis=1)[:h, :w].astype(np.int8).astype(int)
    red, green, blue = (px[..., k].astype(int) for k in range(3))
    signed = lambda v: (v & 255).astype(np.uint8).view(np.int8).astype(int)
    delta = lambda t, c: t * signed(c) >> 5
    out = px.copy()
    sign = 1 if inverse else -1
    new_red = red + sign * delta(e[..., 0], green)
    source_red = new_red if inverse else red
    out[..., 0] = new_red & 255
    out[..., 2] = (blue + sign * (delta(e[..., 1], green) + delta(e[..., 2], source_red))) & 255
    return out


def subtract_green(px: np.ndarray, inverse: bool) -> np.ndarray:
    out = px.copy()
    for k in (0, 2):
        out[..., k] = px[..., k] + px[..., 1] if inverse else px[..., k] - px[..., 1]
    return out


def _palette_bits(size: int) -> int:
    """Each pixel of the stream holds 2^n indices."""
    return 3 if size <= 2 else 2 if size <= 4 else 1 if size <= 16 else 0


def from_palette(px: np.ndarray, colours: np.ndarray, width: int) -> np.ndarray:
    pack = _palette_bits(len(colours))
    each = 8 >> pack
    index = px[..., 1]
    if pack:
        parts = [(index >> np.uint8(each * k)) & np.uint8((1 << each) - 1) for k in range(1 << pack)]
        index = np.stack(parts, axis=2).reshape(len(px), -1)[:, :width]
    table_ = np.zeros((256, 4), np.uint8)
    table_[: len(colours)] = colours  # indices beyond the palette are transparent black
    return table_[index]


def lossless_stream(data: bytes) -> bytes:
    """The lossless bit stream of a file, which other chunks may precede."""
    at = 12 if data[:4] == b"RIFF" and data[8:12] == b"WEBP" else len(data)
    while at + 9 <= len(data):
        size = struct.unpack_from("<I", data, at + 4)[0]
        if data[at : at + 4] == b"VP8L" and data[at + 8] == SIGNATURE:
            return data[at + 9 : at + 8 + size]
        at += 8 + size + (size & 1)
    raise ValueError("not a lossless WebP file")


def _opened(data: bytes) -> tuple[BitReader, int, int, list]:
    """A file up to its pixels: reader, width and height of what is stored, and what inverts the transforms."""
    bits = BitReader(lossless_stream(data))
    width, height = 1 + bits.read(14), 1 + bits.read(14)
    bits.read(1)  # whether alpha matters is a hint only
    if bits.read(3):
        raise ValueError("unknown version")
    undo, now = [], width
    while bits.read(1):
        kind = bits.read(2)
        if kind == SUBTRACT_GREEN:
            undo.append(lambda px: subtract_green(px, True))
        elif kind == PALETTE:
            size = 1 + bits.read(8)
            colours = np.cumsum(read_pixels(bits, size, 1, False)[0], axis=0, dtype=np.uint8)
            undo.append(lambda px, c=colours, w=now: from_palette(px, c, w))
            pack = _palette_bits(size)
            now = (now + (1 << pack) - 1) >> pack
        else:
            block = 2 + bits.read(3)
            side = lambda n, b=block: (n + (1 << b) - 1) >> b
            sub = read_pixels(bits, side(now), side(height), False)
            if kind == PREDICTOR:
                undo.append(lambda px, m=sub[..., 1] & 15, b=block: predictor(px, m, b, True))
            else:
                undo.append(lambda px, e=sub[..., [2, 1, 0]], b=block: cross_colour(px, e, b, True))
    return bits, now, height, undo


def _inverted(px: np.ndarray, undo: list) -> np.ndarray:
    for f in reversed(undo):
        px = f(px)
    return px


def decode(data: bytes) -> np.ndarray:
    """Pixels (height, width, 4) of a lossless WebP file: R, G, B, A."""
    bits, width, height, undo = _opened(data)
    return _inverted(read_pixels(bits, width, height, True), undo)


#: Images that are read in step: their longest code and most pixels, and the bytes of streams taken at once.
STEP_CODE, STEP_PIXELS, STEP_BYTES = 12, 1 << 16, 2 << 20


def _step_codes(bits: BitReader) -> list[PrefixCode] | None:
    """The codes of an image of literals only; None, and nothing read, if it has other symbols or arrays read it faster."""
    first = bits.at
    if not bits.read(1) and not bits.read(1):
        codes = [read_code(bits, size) for size in (280, 256, 256, 256, 40)][:4]
        green = codes[0].single if codes[0].single is not None else int(codes[0].order.max())
        if green < 256 and max(c.most for c in codes) <= STEP_CODE and not all(c.single is not None or c.flat == 8 for c in codes):
            return codes
    bits.at = first
    return None


def _read_in_step(readers: list[BitReader], codes: list[list[PrefixCode]], sizes: np.ndarray) -> list[np.ndarray]:
    """(n, 4) green, red, blue, alpha of several images of literals, the next value of all of them at a time."""
    order = np.argsort(-sizes, kind="stable")
    sizes = sizes[order]
    longest = int(sizes[0])
    own = {id(c): c for group in codes for c in group}
    tables = np.concatenate([c.lookup for c in own.values()])
    starts = dict(zip(own, np.cumsum([0, *(len(c.lookup) for c in own.values())]).tolist(), strict=False))
    base = [np.array([starts[id(codes[i][k])] for i in order]) for k in range(4)]
    mask = [np.array([(1 << codes[i][k].most) - 1 for i in order]) for k in range(4)]
    ends = 8 * np.cumsum([len(r.data) for r in readers])
    at = (ends - 8 * np.array([len(r.data) for r in readers]) + [r.at for r in readers])[order]
    data = np.frombuffer(b"".join(r.data for r in readers) + bytes(longest * STEP_CODE // 2 + 8), np.uint8).astype(np.int64)
    ahead = data[:-2] | data[1:-1] << 8 | data[2:] << 16  # the bits from each byte on
    offsets = np.cumsum(np.r_[0, 4 * sizes])
    out, to = np.empty(offsets[-1], np.uint8), offsets[:-1].copy()
    going = np.searchsorted(-sizes, -np.arange(longest), side="left").tolist()  # images with more pixels than that
    n = -1
    for more in going:
        if more != n:
            n = more
            p, t, b, m = at[:n], to[:n], [x[:n] for x in base], [x[:n] for x in mask]
        for k in range(4):
            found = tables[b[k] + (ahead[p >> 3] >> (p & 7) & m[k])]
            out[t] = found >> 4
            p += found & 15
            t += 1
    if (at > ends[order]).any():
        raise ValueError("the stream ends early")
    parts: list = [None] * len(order)
    for i, first, n in zip(order.tolist(), offsets.tolist(), sizes.tolist(), strict=False):
        parts[i] = out[first : first + 4 * n].reshape(-1, 4)
    return parts


def decode_all(files: list[bytes]) -> list[np.ndarray]:
    """`decode` of each of several files; those that hold literals only are read in step."""
    out: list = [None] * len(files)
    held, amount = [], 0

    def close():
        found = _read_in_step([h[1] for h in held], [h[2] for h in held], np.array([h[3] * h[4] for h in held])) if held else []
        for (i, _, _, width, height, undo), px in zip(held, found, strict=True):
            out[i] = _inverted(px[:, [1, 0, 2, 3]].reshape(height, width, 4), undo)
        held.clear()

    for i, data in enumerate(files):
        bits, width, height, undo = _opened(data)
        codes = _step_codes(bits) if width * height <= STEP_PIXELS else None
        if codes is None:
            out[i] = _inverted(read_pixels(bits, width, height, True), undo)
            continue
        held.append((i, bits, codes, width, height, undo))
        amount += len(bits.data)
        if amount >= STEP_BYTES:
            close()
            amount = 0
    close()
    return out


class BitWriter:
    def __init__(self):
        self.value, self.n, self.done = 0, 0, []

    def write(self, value: int, n: int) -> None:
        self.value |= value << self.n
        self.n += n
        if self.n >= 4096:
            whole = self.n >> 3
            self.done.append((self.value & ((1 << 8 * whole) - 1)).to_bytes(whole, "little"))
            self.value >>= 8 * whole
            self.n -= 8 * whole

    def code(self, code: PrefixCode, symbol: int) -> None:
        if code.single is None:
            n, c = code.codes[symbol]
            self.write(int(f"{c:0{n}b}"[::-1], 2), n)  # codes go most significant bit first

    def bytes(self) -> bytes:
        return b"".join(self.done) + self.value.to_bytes((self.n + 7) >> 3, "little")


def code_lengths(counts: np.ndarray, most: int = 15) -> list[int]:
    """Lengths of a prefix code for the symbols that occur, none above `most`."""
    import heapq

    counts = np.asarray(counts)
    used = np.flatnonzero(counts).tolist()
    lengths = [0] * len(counts)
    if len(used) < 2:
        for s in used or [0]:
            lengths[s] = 1
        return lengths
    floor = 1
    while True:
        heap = [(max(int(counts[s]), floor), s, (s,)) for s in used]
        heapq.heapify(heap)
        lengths = [0] * len(counts)
        while len(heap) > 1:
            a, b = heapq.heappop(heap), heapq.heappop(heap)
            for s in a[2] + b[2]:
                lengths[s] += 1
            heapq.heappush(heap, (a[0] + b[0], min(a[1], b[1]), a[2] + b[2]))
        if max(lengths) <= most:
            return lengths
        floor *= 2


def write_code(out: BitWriter, lengths: list[int]) -> PrefixCode:
    used = [s for s, n in enumerate(lengths) if n]
    if len(used) <= 2 and all(s < 256 for s in used) and all(lengths[s] == 1 for s in used):
        out.write(1, 1)
        out.write(len(used) == 2, 1)
        wide = used[0] > 1
        out.write(wide, 1)
        out.write(used[0], 8 if wide else 1)
        if len(used) == 2:
            out.write(used[1], 8)
        return PrefixCode(lengths)
    # runs: (symbol, extra value, extra bits)
    runs, last = [], 8
    for v, group in groupby(lengths):
        n = len(list(group))
        if v and v != last:
            runs.append((v, 0, 0))
            n, last = n - 1, v
        while n >= 3:
            step = min(n, 6 if v else 138)
            runs.append((16, step - 3, 2) if v else (17, step - 3, 3) if step < 11 else (18, step - 11, 7))
            n -= step
        runs += [(v, 0, 0)] * n
    whole = len(runs)
    while len(runs) > 2 and runs[-1][0] in (0, 17, 18):  # what is left out at the end is unused
        runs.pop()
    inner_lengths = code_lengths(np.bincount([r[0] for r in runs], minlength=19), 7)
    inner = PrefixCode(inner_lengths)
    count = max(4, max(k + 1 for k, s in enumerate(LENGTH_CODE_ORDER) if inner_lengths[s]))
    out.write(0, 1)
    out.write(count - 4, 4)
    for s in LENGTH_CODE_ORDER[:count]:
        out.write(inner_lengths[s], 3)
    out.write(len(runs) < whole, 1)
    if len(runs) < whole:
        wide = max(0, ((len(runs) - 2).bit_length() - 1) // 2)
        out.write(wide, 3)
        out.write(len(runs) - 2, 2 + 2 * wide)
    for s, value, extra in runs:
        out.code(inner, s)
        out.write(value, extra)
    return PrefixCode(lengths)


def _symbol(amount: int) -> tuple[int, int, int]:
    """Symbol, extra bits' value and their number, for a length or distance."""
    if amount <= 4:
        return amount - 1, 0, 0
    v = amount - 1
    extra = v.bit_length() - 2
    return 2 * extra + 2 + ((v >> extra) & 1), v & ((1 << extra) - 1), extra


def write_pixels(out: BitWriter, px: np.ndarray, top: bool, cache_bits: int = 0, references: bool = False, group_bits: int = 0) -> None:
    """One entropy-coded image with optimal prefix codes; `group_bits` > 0 gives odd and even blocks codes of their own."""
    height, width, _ = px.shape
    argb = np.ascontiguousarray(px[..., [2, 1, 0, 3]]).view("<u4").reshape(-1).tolist()
    n = len(argb)
    out.write(bool(cache_bits), 1)
    if cache_bits:
        out.write(cache_bits, 4)
    group_of = lambda at: 0
    if top:
        out.write(bool(group_bits), 1)
        if group_bits:
            out.write(group_bits - 2, 3)
            across, down = ((v + (1 << group_bits) - 1) >> group_bits for v in (width, height))
            which = np.zeros((down, across, 4), np.uint8)
            which[..., 1] = np.add.outer(np.arange(down), np.arange(across)) & 1
            write_pixels(out, which, False)
            group_of = lambda at: int(which[at // width >> group_bits, at % width >> group_bits, 1])
    near = {}
    for k, (dx, dy) in reversed(list(enumerate(near_offsets(), 1))):
        near[max(1, dx + dy * width)] = k
    tokens, at, seen, cache = [], 0, {}, {}
    slot = lambda c: (CACHE_MULTIPLIER * c & 0xFFFFFFFF) >> (32 - cache_bits)
    while at < n:
        run, far = 0, 0
        if references and (before := seen.get(tuple(argb[at : at + 3]))) is not None:
            while at + run < n and run < 4096 and argb[before + run] == argb[at + run]:
                run += 1
            far = at - before
        step = run if run >= 3 else 1
        if run >= 3:
            tokens.append((group_of(at), "back", _symbol(run), _symbol(near.get(far, far + 120))))
        elif cache_bits and cache.get(slot(argb[at])) == argb[at]:
            tokens.append((group_of(at), "cache", slot(argb[at])))
        else:
            tokens.append((group_of(at), "pixel", argb[at]))
        for k in range(at, at + step):
            if references:
                seen[tuple(argb[k : k + 3])] = k
            if cache_bits:
                cache[slot(argb[k])] = argb[k]
        at += step
    channels = lambda c: (c >> 8 & 255, c >> 16 & 255, c & 255, c >> 24)
    groups = 1 + max((t[0] for t in tokens), default=0)
    if group_bits and top:
        groups = 1 + int(which[..., 1].max())
    counts = [[np.zeros(280 + (1 << cache_bits if cache_bits else 0), int)] + [np.zeros(256, int) for _ in range(3)] + [np.zeros(40, int)] for _ in range(groups)]
    for g, kind, *v in tokens:
        if kind == "pixel":
            for k, c in enumerate(channels(v[0])):
                counts[g][k][c] += 1
        elif kind == "cache":
            counts[g][0][280 + v[0]] += 1
        else:
            counts[g][0][256 + v[0][0]] += 1
            counts[g][4][v[1][0]] += 1
    codes = [[write_code(out, code_lengths(c)) for c in group] for group in counts]
    for g, kind, *v in tokens:
        if kind == "pixel":
            for k, c in enumerate(channels(v[0])):
                out.code(codes[g][k], c)
        elif kind == "cache":
            out.code(codes[g][0], 280 + v[0])
        else:
            (ls, lv, ln), (ds, dv, dn) = v
            out.code(codes[g][0], 256 + ls)
            out.write(lv, ln)
            out.code(codes[g][4], ds)
            out.write(dv, dn)


def _head(width: int, height: int) -> BitWriter:
    out = BitWriter()
    for v, n in ((width - 1, 14), (height - 1, 14), (1, 1), (0, 3)):
        out.write(v, n)
    return out


def _container(stream: bytes) -> bytes:
    chunk = bytes([SIGNATURE]) + stream
    padded = chunk + b"\0" * (len(chunk) & 1)
    return b"RIFF" + struct.pack("<I", 12 + len(padded)) + b"WEBPVP8L" + struct.pack("<I", len(chunk)) + padded


def encode(px: np.ndarray, transforms: tuple[str, ...] = (), block_bits: int = 2, modes: np.ndarray | None = None, elements: np.ndarray | None = None, cache_bits: int = 0, references: bool = False, group_bits: int = 0) -> bytes:
    """Pixels (height, width, 4) to a file, with any of the transforms predictor, cross, green, palette in the order given."""
    px = np.asarray(px, np.uint8)
    height, width, _ = px.shape
    out = _head(width, height)
    side = lambda n: (n + (1 << block_bits) - 1) >> block_bits
    for name in transforms:
        out.write(1, 1)
        rows, columns = side(height), side(px.shape[1])
        sub = np.zeros((rows, columns, 4), np.uint8)
        if name == "green":
            out.write(SUBTRACT_GREEN, 2)
            px = subtract_green(px, False)
        elif name == "palette":
            out.write(PALETTE, 2)
            colours, index = np.unique(px.reshape(-1, 4), axis=0, return_inverse=True)
            out.write(len(colours) - 1, 8)
            write_pixels(out, np.diff(colours, axis=0, prepend=np.zeros((1, 4), np.uint8)).astype(np.uint8)[None], False)
            pack = _palette_bits(len(colours))
            index = index.reshape(height, -1)
            wide = -(-index.shape[1] // (1 << pack))
            full = np.zeros((height, wide << pack), np.uint8)
            full[:, : index.shape[1]] = index
            px = np.zeros((height, wide, 4), np.uint8)
            px[..., 3] = 255
            for k in range(1 << pack):
                px[..., 1] |= full[:, k :: 1 << pack] << np.uint8((8 >> pack) * k)
        elif name == "predictor":
            out.write(PREDICTOR, 2)
            out.write(block_bits - 2, 3)
            sub[..., 1] = np.arange(rows * columns).reshape(rows, columns) % 14 if modes is None else modes
            write_pixels(out, sub, False)
            px = predictor(px, sub[..., 1], block_bits, False)
        else:
            out.write(CROSS_COLOUR, 2)
            out.write(block_bits - 2, 3)
            e = np.arange(rows * columns * 3).reshape(rows, columns, 3) * 37 % 256 if elements is None else elements
            sub[..., [2, 1, 0]] = e
            sub[..., 3] = 255
            write_pixels(out, sub, False)
            px = cross_colour(px, sub[..., [2, 1, 0]], block_bits, False)
    out.write(0, 1)
    write_pixels(out, px, True, cache_bits, references, group_bits)
    return _container(out.bytes())


_FLAT_CODES: list[tuple[int, int]] = []


def _flat_codes() -> tuple[int, int]:
    """The bits, and their number, of: no transform, no colour cache, one set of codes of eight bits."""
    if _FLAT_CODES:
        return _FLAT_CODES[0]
    out = BitWriter()
    out.write(0, 3)
    for size in (280, 256, 256, 256):
        write_code(out, [8] * 256 + [0] * (size - 256))
    write_code(out, [1] + [0] * 39)
    _FLAT_CODES.append((out.value, out.n))
    return _FLAT_CODES[0]


def store(payload: bytes) -> bytes:
    """Bytes (a positive multiple of 64) as pixels, four a pixel, in codes of eight bits."""
    pixels = len(payload) // 4
    width = 16 if pixels <= 16 * MOST_SIDE else MOST_SIDE
    height = -(-pixels // width)
    if height > MOST_SIDE:
        raise ValueError("more than a gigabyte does not fit into one image")
    out = _head(width, height)
    out.write(*_flat_codes())
    px = np.zeros((width * height, 4), np.uint8)
    px[:pixels] = np.frombuffer(payload, np.uint8).reshape(-1, 4)
    body = _REVERSED[px[:, [1, 0, 2, 3]].reshape(-1)]
    stream = np.frombuffer(out.bytes(), np.uint8)
    shift = out_bits(out) & 7
    if shift:
        spread = np.zeros(len(body) + 1, np.uint8)
        spread[:-1] = body << np.uint8(shift)
        spread[1:] |= body >> np.uint8(8 - shift)
        spread[0] |= stream[-1]
        return _container(stream[:-1].tobytes() + spread.tobytes())
    return _container(stream.tobytes() + body.tobytes())


def out_bits(out: BitWriter) -> int:
    return 8 * sum(map(len, out.done)) + out.n


#: Bytes of one image, and the longest code, of `stored_images`.
TILE_BYTES, LONGEST_CODE = 4 * 4096, 11


def _spread(counts: np.ndarray) -> float:
    """Bits that values of these counts take at least."""
    c = counts[counts > 0]
    return float(c.sum() * np.log2(c.sum()) - (c * np.log2(c)).sum())


def _tile(payload: bytes) -> bytes:
    """At most `TILE_BYTES` (a multiple of 64) as the smallest of several files."""
    px = np.frombuffer(payload, np.uint8).reshape(-1, 16, 4)
    files = []
    colours = px.reshape(-1).view("<u4")
    if len(set(colours[:64].tolist())) <= 16 and len(np.unique(colours)) <= 16:
        files.append(encode(px, ("palette",), references=True))
    less = subtract_green(px, False)
    count = lambda a, channels: np.bincount(a[..., channels].reshape(-1), minlength=256)
    plain, kept, moved = count(px, [0, 1, 2, 3]), count(px, [1, 3]), count(less, [0, 2])
    out = _head(16, len(px))
    if green := _spread(kept) + _spread(moved) < _spread(plain):
        out.write(1 | SUBTRACT_GREEN << 1, 3)
    lengths = [code_lengths(c, LONGEST_CODE) for c in ((kept, moved) if green else (plain,))]
    out.write(0, 3)  # no further transform, cache or blocks
    of = (0, 1, 1, 0) if green else (0, 0, 0, 0)
    described = []
    for some in lengths:
        alone = BitWriter()
        described.append((write_code(alone, some), alone.value, alone.n))
    codes = [described[g][0] for g in of]
    for k, g in enumerate(of):
        if k == 0 and lengths[g][255]:  # green has 24 symbols more, which a description that ends before them need not name
            write_code(out, lengths[g] + [0] * 24)
        else:
            out.write(*described[g][1:])
    out.write(1, 4)  # distances: the single symbol 0
    sizes, words = np.zeros((4, 256), np.int32), np.zeros((4, 256), np.int32)
    for k, code in enumerate(codes):
        if code.single is None:
            sizes[k, code.order], words[k, code.order] = code.lengths, code.words
    values = (less if green else px).reshape(-1, 4)[:, [1, 0, 2, 3]]
    size, word = (a[np.arange(4), values].reshape(-1) for a in (sizes, words))
    left = np.repeat(np.cumsum(size, dtype=np.int32), size)
    left -= np.arange(1, len(left) + 1, dtype=np.int32)  # bits of the word that follow each bit
    body = (np.repeat(word, size) >> left & 1).astype(np.uint8)
    head = np.unpackbits(np.frombuffer(out.bytes(), np.uint8), bitorder="little")[: out_bits(out)]
    files.append(_container(np.packbits(np.concatenate([head, body]), bitorder="little").tobytes()))
    if len(files[-1]) > len(payload):
        files.append(store(payload))
    return min(files, key=len)


def stored_images(payload: bytes) -> list[bytes]:
    """Bytes (a positive multiple of 64) as files of 16 pixels a row, to be read one below the other."""
    return [_tile(payload[at : at + TILE_BYTES]) for at in range(0, len(payload), TILE_BYTES)]


def features(px: np.ndarray, used: int) -> str:
    """Size and, over the first `used` samples in reading order, mean, entropy in bits and share of eight value ranges."""
    samples = px.reshape(-1)[:used]
    counts = np.bincount(samples, minlength=256)
    p = counts[counts > 0] / used
    shares = counts.reshape(8, 32).sum(axis=1) * 1000 // used
    return f"{px.shape[1]}x{px.shape[0]};{int(samples.sum(dtype=np.int64)) / used:.4f};{-float((p * np.log2(p)).sum()) + 0.0:.4f};" + ",".join(map(str, shares))


def media_rows(texts: list[str | None]) -> list[tuple]:
    """The media columns of some texts, whose images are read together."""
    data = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
    payloads = [d + b"\0" * (-len(d) % 64 or (64 if not d else 0)) for d in data]
    files = [stored_images(p) for p in payloads]
    read = iter(decode_all([f for some in files for f in some]))
    rows = []
    for d, p, some in zip(data, payloads, files, strict=True):
        px = np.concatenate([next(read) for _ in some])
        back, stored = px.tobytes(), b"".join(some)
        described = features(px, len(p))
        rows.append((len(d), len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-64:]), len(stored), hashlib.sha256(stored).hexdigest(), described))
    return rows


MEDIA_SCHEMA = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def media_columns(docs: DataFrame) -> DataFrame:
    """Stores every text as lossless images, reads the stored bytes back and describes both."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        types = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())
        names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
        for batch in batches:
            rows = media_rows(batch.column(1).to_pylist())
            columns = zip(*rows, strict=True) if rows else [[]] * 7
            yield pa.record_batch([batch.column(0), *(pa.array(c, t) for c, t in zip(columns, types, strict=True))], names=names)

    return map_in_arrow(docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")), run, MEDIA_SCHEMA)


def pixel_columns(media: DataFrame, media_col: str = "media") -> DataFrame:
    """Decodes a column of lossless WebP files: adds width, height and pixels (R, G, B, A bytes); null or unreadable files give nulls."""
    from pyspark.sql.types import BinaryType, IntegerType, StructField, StructType

    at = media.columns.index(media_col)
    schema = StructType([*media.schema.fields, StructField("width", IntegerType()), StructField("height", IntegerType()), StructField("pixels", BinaryType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = []
            for data in batch.column(at):
                try:
                    px = decode(data.as_py() or b"")
                    found.append((px.shape[1], px.shape[0], px.tobytes()))
                except ValueError:
                    found.append((None, None, None))
            columns = list(zip(*found, strict=True)) if found else [[]] * 3
            yield pa.record_batch([*batch.columns, pa.array(columns[0], pa.int32()), pa.array(columns[1], pa.int32()), pa.array(columns[2], pa.binary())], names=schema.names)

    return map_in_arrow(media, run, schema)


def op7_lossless_webp(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media_columns(table(spark, sf_dir, "documents"))
