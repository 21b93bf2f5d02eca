"""Integer and bit codecs: pure functions over lists of integers, no Spark."""

from __future__ import annotations

import heapq

BLOCK = 128


class BitWriter:
    """Bits, the most significant first."""

    def __init__(self):
        self.value, self.bits = 0, 0

    def put(self, value: int, width: int) -> None:
        if width:
            self.value = self.value << width | value
            self.bits += width

    def done(self) -> bytes:
        pad = -self.bits % 8
        return (self.value << pad).to_bytes((self.bits + pad) // 8, "big")


class BitReader:
    def __init__(self, data: bytes):
        self.value, self.left = int.from_bytes(data, "big"), 8 * len(data)

    def get(self, width: int) -> int:
        if not width:
            return 0
        self.left -= width
        return self.value >> self.left & (1 << width) - 1


def varbyte(value: int) -> bytes:
    """Seven bits a byte, the lowest first; the high bit says that more follow."""
    out = bytearray()
    while value >= 128:
        out.append(value & 127 | 128)
        value >>= 7
    out.append(value)
    return bytes(out)


def read_varbyte(data: bytes, at: int) -> tuple[int, int]:
    value = shift = 0
    while True:
        b = data[at]
        value |= (b & 127) << shift
        at, shift = at + 1, shift + 7
        if b < 128:
            return value, at


# interpolative


def _minimal(out: BitWriter, value: int, count: int) -> None:
    """One of `count` values in a truncated binary code."""
    width = count.bit_length() - 1
    short = (2 << width) - count
    if value < short:
        out.put(value, width)
    else:
        out.put(value + short, width + 1)


def _read_minimal(bits: BitReader, count: int) -> int:
    width = count.bit_length() - 1
    short = (2 << width) - count
    value = bits.get(width)
    return value if value < short else (value << 1 | bits.get(1)) - short


def interp_encode(values: list[int]) -> bytes:
    """Strictly increasing values from 1 up: the last one in full, then middles inside what their neighbours leave."""
    if not values:
        return b"\x00"
    out = BitWriter()
    todo = [(0, len(values) - 1, 1, values[-1] - 1)]
    while todo:
        a, b, low, high = todo.pop()
        if a >= b or high - low + 1 == b - a:  # nothing between, or no choice
            continue
        mid = (a + b) // 2
        first, last = low + mid - a, high - (b - 1 - mid)
        _minimal(out, values[mid] - first, last - first + 1)
        todo.append((mid + 1, b, values[mid] + 1, high))
        todo.append((a, mid, low, values[mid] - 1))
    return varbyte(len(values)) + varbyte(values[-1]) + out.done()


def interp_decode(data: bytes) -> list[int]:
    n, at = read_varbyte(data, 0)
    if not n:
        return []
    top, at = read_varbyte(data, at)
    bits, values = BitReader(data[at:]), [0] * n
    values[-1] = top
    todo = [(0, n - 1, 1, top - 1)]
    while todo:
        a, b, low, high = todo.pop()
        if a >= b:
            continue
        if high - low + 1 == b - a:
            values[a:b] = range(low, high + 1)
            continue
        mid = (a + b) // 2
        first, last = low + mid - a, high - (b - 1 - mid)
        values[mid] = first + _read_minimal(bits, last - first + 1)
        todo.append((mid + 1, b, values[mid] + 1, high))
        todo.append((a, mid, low, values[mid] - 1))
    return values


# patched frame of reference


def _high_bytes(value: int) -> int:
    return max(1, -(-value.bit_length() // 7))


def pfor_cost(values: list[int], width: int) -> int:
    """Bytes of a block at a width: two of header, the low bits, and per exception its place and high part."""
    return 2 + -(-len(values) * width // 8) + sum(1 + _high_bytes(v >> width) for v in values if v >> width)


def pfor_width(values: list[int], rule: str = "best") -> int:
    """best: the smallest block; tenth: the smallest width with at most a tenth of exceptions."""
    top = max((v.bit_length() for v in values), default=0)
    if rule == "tenth":
        return next(w for w in range(top + 1) if 10 * sum(v >> w > 0 for v in values) <= len(values))
    return min(range(top + 1), key=lambda w: (pfor_cost(values, w), w))


def pfor_encode(values: list[int], rule: str = "best") -> bytes:
    """Up to 128 values from 0 up."""
    width, out, extra, n = pfor_width(values, rule), BitWriter(), b"", 0
    for i, v in enumerate(values):
        out.put(v & (1 << width) - 1, width)
        if v >> width:
            extra += bytes([i]) + varbyte(v >> width)
            n += 1
    # width and the number of values share two bytes; exceptions run to the block's end
    return (width << 8 | len(values)).to_bytes(2, "big") + out.done() + extra


def pfor_decode(data: bytes) -> list[int]:
    head = int.from_bytes(data[:2], "big")
    width, n = head >> 8, head & 255
    at = 2 + -(-n * width // 8)
    bits = BitReader(data[2:at])
    values = [bits.get(width) for _ in range(n)]
    while at < len(data):
        i = data[at]
        high, at = read_varbyte(data, at + 1)
        values[i] |= high << width
    return values


# other codecs, as ceilings


def gamma_bits(value: int) -> int:
    return 2 * value.bit_length() - 1


# one interface for gap blocks


def encode_gaps(gaps: list[int], codec: str) -> bytes:
    """A block of gaps (1 and more)."""
    if codec == "interp":
        sums, total = [], 0
        for g in gaps:
            total += g
            sums.append(total)
        return interp_encode(sums)
    if codec == "pfor":
        return pfor_encode([g - 1 for g in gaps])
    if codec == "varbyte":
        return b"".join(varbyte(g - 1) for g in gaps)
    if codec == "raw":
        return b"".join(g.to_bytes(4, "big") for g in gaps)
    raise ValueError(codec)


def decode_gaps(data: bytes, codec: str) -> list[int]:
    if codec == "interp":
        sums = interp_decode(data)
        return [b - a for a, b in zip([0, *sums], sums, strict=False)]
    if codec == "pfor":
        return [v + 1 for v in pfor_decode(data)]
    if codec == "varbyte":
        out, at = [], 0
        while at < len(data):
            v, at = read_varbyte(data, at)
            out.append(v + 1)
        return out
    if codec == "raw":
        return [int.from_bytes(data[i : i + 4], "big") for i in range(0, len(data), 4)]
    raise ValueError(codec)


def pack_flags(flags: list[bool]) -> bytes:
    out = BitWriter()
    for f in flags:
        out.put(int(f), 1)
    return out.done()


def unpack_flags(data: bytes, n: int) -> list[bool]:
    bits = BitReader(data)
    return [bool(bits.get(1)) for _ in range(n)]


# Huffman over a hierarchy of chunks


def huffman_lengths(histogram: dict[int, int]) -> dict[int, int]:
    """Code length of each symbol; a lone symbol has a length of 1."""
    if not histogram:
        return {}
    heap = [(n, s, (s,)) for s, n in histogram.items()]
    heapq.heapify(heap)
    lengths = dict.fromkeys(histogram, 0 if len(heap) > 1 else 1)
    while len(heap) > 1:
        n, s, x = heapq.heappop(heap)
        m, t, y = heapq.heappop(heap)
        for symbol in x + y:
            lengths[symbol] += 1
        heapq.heappush(heap, (n + m, min(s, t), x + y))
    return lengths


def canonical_codes(lengths: dict[int, int]) -> dict[int, tuple[int, int]]:
    """symbol -> (code, length)."""
    codes, code, last = {}, 0, 0
    for symbol, n in sorted(lengths.items(), key=lambda x: (x[1], x[0])):
        code <<= n - last
        codes[symbol] = (code, n)
        code, last = code + 1, n
    return codes


def vector_levels(ordinals: list[int], length: int, fan: int = 8) -> list[list[tuple[int, int]]]:
    """Non-zero chunks (index, mask) of a bit vector, of the vector over its chunks, and so on up to one chunk."""
    levels, at = [], sorted(set(ordinals))
    while True:
        chunks: dict[int, int] = {}
        for o in at:
            chunks[(o - 1) // fan] = chunks.get((o - 1) // fan, 0) | 1 << (o - 1) % fan
        levels.append(sorted(chunks.items()))
        length = -(-length // fan)
        if length <= 1:
            return levels
        at = [i + 1 for i in chunks]


def huff_encode(ordinals: list[int], length: int, codes: list[dict[int, tuple[int, int]]], fan: int = 8) -> bytes:
    """A non-empty vector, from its topmost chunk down; codes: one table per level."""
    out = BitWriter()
    for level in reversed(list(enumerate(vector_levels(ordinals, length, fan)))):
        for _, mask in level[1]:
            out.put(*codes[level[0]][mask])
    return out.done()


def huff_decode(data: bytes, length: int, codes: list[dict[int, tuple[int, int]]], fan: int = 8) -> list[int]:
    depth, n = 1, -(-length // fan)
    while n > 1:
        n, depth = -(-n // fan), depth + 1
    bits, at = BitReader(data), [0]
    for level in range(depth - 1, -1, -1):
        table = {(n, code): symbol for symbol, (code, n) in codes[level].items()}
        found = []
        for i in at:
            code = width = 0
            while (width, code) not in table:
                code, width = code << 1 | bits.get(1), width + 1
            mask = table[width, code]
            found += [i * fan + b for b in range(fan) if mask >> b & 1]
        at = found
    return [o + 1 for o in at]


# binary arithmetic coder, 32-bit range

_FULL, _HALF, _QUARTER = (1 << 32) - 1, 1 << 31, 1 << 30


class ArithmeticEncoder:
    """Codes bits at 16-bit probabilities of a one."""

    def __init__(self):
        self.low, self.high, self.pending, self.out = 0, _FULL, 0, []

    def _emit(self, bit: int) -> None:
        self.out.append(bit)
        self.out += [1 - bit] * self.pending
        self.pending = 0

    def put(self, bit: int, one: int) -> None:
        span = self.high - self.low + 1
        split = self.low + (span * one >> 16) - 1
        if bit:
            self.high = split
        else:
            self.low = split + 1
        while True:
            if self.high < _HALF:
                self._emit(0)
            elif self.low >= _HALF:
                self._emit(1)
                self.low, self.high = self.low - _HALF, self.high - _HALF
            elif self.low >= _QUARTER and self.high < 3 * _QUARTER:
                self.pending += 1
                self.low, self.high = self.low - _QUARTER, self.high - _QUARTER
            else:
                return
            self.low, self.high = 2 * self.low, 2 * self.high + 1

    def done(self) -> bytes:
        self.pending += 1
        self._emit(int(self.low >= _QUARTER))
        bits = self.out + [0] * (-len(self.out) % 8)
        return bytes(sum(b << 7 - j for j, b in enumerate(bits[i : i + 8])) for i in range(0, len(bits), 8))


class ArithmeticDecoder:
    def __init__(self, data: bytes):
        self.data, self.at, self.low, self.high, self.value = data, 0, 0, _FULL, 0
        for _ in range(32):
            self.value = 2 * self.value + self._bit()

    def _bit(self) -> int:
        byte, k = divmod(self.at, 8)
        self.at += 1
        return self.data[byte] >> 7 - k & 1 if byte < len(self.data) else 0

    def get(self, one: int) -> int:
        span = self.high - self.low + 1
        split = self.low + (span * one >> 16) - 1
        bit = int(self.value <= split)
        if bit:
            self.high = split
        else:
            self.low = split + 1
        while True:
            if self.high < _HALF:
                less = 0
            elif self.low >= _HALF:
                less = _HALF
            elif self.low >= _QUARTER and self.high < 3 * _QUARTER:
                less = _QUARTER
            else:
                return bit
            self.low, self.high, self.value = 2 * (self.low - less), 2 * (self.high - less) + 1, 2 * (self.value - less) + self._bit()


def quantise(probability: float) -> int:
    """A probability of a one as a 16-bit share, never 0 or all."""
    return min(65535, max(1, round(probability * 65536)))
