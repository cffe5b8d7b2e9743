"""Packed integers, bit vectors with rank and select, zeta codes, and blobs of arrays."""

from __future__ import annotations

import json

import numpy as np

WORD = 64
#: Words that share one counter of the rank directory.
BLOCK = 8


def width_of(most: int) -> int:
    """Bits of the largest value, one at least."""
    return max(1, int(most).bit_length())


def log2_up(n: int) -> int:
    """ceil(log2(n)) of n >= 1."""
    return max(0, (int(n) - 1).bit_length())


def pack(values: np.ndarray, width: int) -> np.ndarray:
    """Values of width bits each, low bits first, as 64-bit words."""
    values = values.astype(np.uint64)
    bit = np.arange(len(values), dtype=np.uint64) * np.uint64(width)
    word, low = (bit >> np.uint64(6)).astype(np.int64), bit & np.uint64(63)
    out = np.zeros(-(-len(values) * width // WORD) + 1, np.uint64)
    np.bitwise_or.at(out, word, values << low)
    over = low + np.uint64(width) > np.uint64(WORD)
    np.bitwise_or.at(out, word[over] + 1, values[over] >> (np.uint64(WORD) - low[over]))
    return out


def unpack(words: np.ndarray, width: int, at: np.ndarray) -> np.ndarray:
    """The values at the given places."""
    bit = at.astype(np.uint64) * np.uint64(width)
    word, low = (bit >> np.uint64(6)).astype(np.int64), bit & np.uint64(63)
    out = words[word] >> low
    over = low + np.uint64(width) > np.uint64(WORD)
    out[over] |= words[word[over] + 1] << (np.uint64(WORD) - low[over])
    return (out & np.uint64((1 << width) - 1)).astype(np.int64)


class BitVector:
    """Bits in 64-bit words with one counter per block of words; ranks and selects over arrays of places."""

    def __init__(self, words: np.ndarray, length: int, ones_before: np.ndarray | None = None) -> None:
        self.words, self.length = words, length
        if ones_before is None:
            ones = np.bitwise_count(words).astype(np.int64)
            ones_before = np.concatenate(([0], np.cumsum(ones)))[: len(words) + 1 : BLOCK]
        self.ones_before = ones_before
        self.total = int(ones_before[-1])

    @classmethod
    def of(cls, bits: np.ndarray) -> BitVector:
        padded = np.zeros(-(-max(len(bits), 1) // (WORD * BLOCK)) * WORD * BLOCK, bool)
        padded[: len(bits)] = bits
        return cls(np.packbits(padded, bitorder="little").view("<u8"), len(bits))

    def get(self, at: np.ndarray) -> np.ndarray:
        return (self.words[at >> 6] >> (at & 63).astype(np.uint64)) & np.uint64(1) == 1

    def rank(self, at: np.ndarray) -> np.ndarray:
        """Ones before each place."""
        word = at >> 6
        block = word // BLOCK
        out = self.ones_before[np.minimum(block, len(self.ones_before) - 1)].copy()
        for i in range(BLOCK):
            w = block * BLOCK + i
            full = w < word
            out[full] += np.bitwise_count(self.words[w[full]]).astype(np.int64)
        low = (at & 63).astype(np.uint64)
        part = low > 0
        out[part] += np.bitwise_count(self.words[word[part]] & ((np.uint64(1) << low[part]) - np.uint64(1))).astype(np.int64)
        return out

    def select(self, ranks: np.ndarray) -> np.ndarray:
        """Place of the one that has so many ones before it; the length for ranks beyond the last one."""
        out = np.full(len(ranks), self.length, np.int64)
        ok = ranks < self.total
        left = ranks[ok].copy()
        block = np.searchsorted(self.ones_before, left, "right") - 1
        left -= self.ones_before[block]
        word = block * BLOCK
        for _ in range(BLOCK - 1):
            count = np.bitwise_count(self.words[np.minimum(word, len(self.words) - 1)]).astype(np.int64)
            on = left >= count
            left[on] -= count[on]
            word[on] += 1
        low, high = np.zeros(len(left), np.int64), np.full(len(left), 64, np.int64)
        while (high - low > 1).any():
            mid = (low + high) // 2
            mask = np.where(mid < 64, (np.uint64(1) << np.minimum(mid, 63).astype(np.uint64)) - np.uint64(1), np.uint64(0xFFFFFFFFFFFFFFFF))
            fewer = np.bitwise_count(self.words[word] & mask).astype(np.int64) <= left
            low, high = np.where(fewer, mid, low), np.where(fewer, high, mid)
        out[ok] = word * 64 + low
        return out

    def bits(self) -> int:
        """Its own bits and one counter a block, the last one of all ones."""
        return self.length + len(self.ones_before) * width_of(self.length)

    def store(self, name: str) -> dict[str, np.ndarray]:
        """The words and the packed counters as arrays of a blob."""
        return {name: self.words[: -(-self.length // WORD)], f"{name}_ranks": pack(self.ones_before, width_of(self.length))}

    @classmethod
    def stored(cls, arrays: dict[str, np.ndarray], name: str, length: int) -> BitVector:
        """A vector as store() left it; no word is read before it is asked for."""
        blocks = -(-max(length, 1) // (WORD * BLOCK))
        words = np.zeros(blocks * BLOCK, np.uint64)
        words[: len(arrays[name])] = arrays[name]
        return cls(words, length, unpack(arrays[f"{name}_ranks"], width_of(length), np.arange(blocks + 1)))


def zeta_length(x: np.ndarray, k: int) -> np.ndarray:
    """Bits of the zeta code with shrinking k for values from 1 on."""
    x = x.astype(np.int64)
    h = np.floor(np.log2(x)).astype(np.int64) // k
    over = x - (np.int64(1) << (h * k))
    return h + 1 + h * k + np.where(over < (np.int64(1) << (h * k)), k - 1, k)


def zeta_pack(values: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, first bit of each code and the end) of the zeta codes with shrinking k of values from 0 on."""
    x = values.astype(np.int64) + 1
    h = (np.frexp(x.astype(np.float64))[1].astype(np.int64) - 1) // k
    low = np.int64(1) << (h * k)
    wide = h * k + k
    short = (np.int64(1) << wide) - low * ((1 << k) - 1)
    over = x - low
    cut = over < short
    # a one behind h zeros, then the rest in wide - 1 bits if it is among the short ones, else in wide bits
    rest, tail = np.where(cut, over, over + short), np.where(cut, wide - 1, wide)
    code, length = (np.int64(1) << tail) | rest, h + 1 + tail
    start = np.concatenate(([0], np.cumsum(length)))
    bits = np.zeros(int(start[-1]), np.uint8)
    for back in range(int((tail + 1).max(initial=0))):
        on = tail >= back
        bits[start[1:][on] - 1 - back] = (code[on] >> back) & 1
    return np.packbits(bits), start


def _window(data: np.ndarray, at: np.ndarray) -> np.ndarray:
    """The 64 bits from each bit on; data has nine spare bytes at its end."""
    byte, low = at >> 3, (at & 7).astype(np.uint64)
    out = np.zeros(len(at), np.uint64)
    for i in range(8):
        out = (out << np.uint64(8)) | data[byte + i].astype(np.uint64)
    return (out << low) | (data[byte + 8].astype(np.uint64) >> (np.uint64(8) - low))


def zeta_unpack(data: np.ndarray, at: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(value, next bit) of the code at each bit; data has nine spare bytes at its end and values below 2^40."""
    seen = _window(data, at)
    top = (seen >> np.uint64(32)).astype(np.float64)
    h = 32 - np.frexp(top)[1].astype(np.int64)
    low = np.int64(1) << (h * k)
    wide = h * k + k
    short = (np.int64(1) << wide) - low * ((1 << k) - 1)
    rest = seen << (h + 1).astype(np.uint64)
    take = lambda n: np.where(n > 0, rest >> (64 - np.maximum(n, 1)).astype(np.uint64), 0).astype(np.int64)
    over = take(wide - 1)
    long = over >= short
    over = np.where(long, take(wide) - short, over)
    return low + over - 1, at + h + 1 + wide - 1 + long


def dump(meta: dict, arrays: dict[str, np.ndarray]) -> bytes:
    """A blob of a JSON head and raw arrays."""
    head = {"meta": meta, "arrays": [(name, a.dtype.str, len(a)) for name, a in arrays.items()]}
    text = json.dumps(head).encode()
    return b"".join([len(text).to_bytes(4, "little"), text, *(np.ascontiguousarray(a).tobytes() for a in arrays.values())])


def load(blob: bytes) -> tuple[dict, dict[str, np.ndarray]]:
    size = int.from_bytes(blob[:4], "little")
    head, at, arrays = json.loads(blob[4 : 4 + size]), 4 + size, {}
    for name, kind, n in head["arrays"]:
        arrays[name] = np.frombuffer(blob, kind, n, at)
        at += arrays[name].nbytes
    return head["meta"], arrays
