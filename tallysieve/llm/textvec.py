"""Vectorised text primitives shared by the tokenising operators.

A chunk of documents is one array of code points with document offsets. Pre-token
boundaries and span hashes are array expressions over that chunk, so no Python
object is made per token; only spans that need a look-up by text are sliced.
"""

from __future__ import annotations

import hashlib
import unicodedata
from collections.abc import Iterator
from functools import lru_cache

import numpy as np

SPACE, LETTER, NUMBER, OTHER = 0, 1, 2, 3
#: The code points of Unicode's White_Space property.
WHITE_SPACE = [*range(0x09, 0x0E), 0x20, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]
#: Letters and numbers of Unicode 16, which the tokenizer libraries know and Python's older table does not.
NEW_LETTERS = (
    (0x1C89, 0x1C8B), (0xA7CB, 0xA7CE), (0xA7DA, 0xA7DD), (0x105C0, 0x105F4), (0x10D4A, 0x10D66), (0x10D6F, 0x10D86), (0x10EC2, 0x10EC5),
    (0x11380, 0x1138A), (0x1138B, 0x1138C), (0x1138E, 0x1138F), (0x11390, 0x113B6), (0x113B7, 0x113B8), (0x113D1, 0x113D2), (0x113D3, 0x113D4),
    (0x11BC0, 0x11BE1), (0x13460, 0x143FB), (0x16100, 0x1611E), (0x16D40, 0x16D6D), (0x18CFF, 0x18D00), (0x1E5D0, 0x1E5EE), (0x1E5F0, 0x1E5F1),
)
NEW_NUMBERS = ((0x10D40, 0x10D4A), (0x116D0, 0x116E4), (0x11BF0, 0x11BFA), (0x16130, 0x1613A), (0x16D70, 0x16D7A), (0x1CCF0, 0x1CCFA), (0x1E5F1, 0x1E5FB))
CHUNK = 1 << 20
#: Spans longer than this are hashed by a digest: a polynomial modulo 2^64 is weak for long structured strings.
LONG_SPAN = 96
BASE = 0x9E3779B97F4A7C15 | 1
_INV = pow(BASE, -1, 1 << 64)


@lru_cache(maxsize=1)
def char_classes() -> np.ndarray:
    """Class of every code point: white space, letter, number or other."""
    table = np.full(0x110000, OTHER, np.uint8)
    for cp in range(0x110000):
        kind = unicodedata.category(chr(cp))[0]
        if kind == "L":
            table[cp] = LETTER
        elif kind == "N":
            table[cp] = NUMBER
    for kind, ranges in ((LETTER, NEW_LETTERS), (NUMBER, NEW_NUMBERS)):
        for begin, end in ranges:
            table[begin:end] = kind
    table[WHITE_SPACE] = SPACE
    return table


def chunked(texts: list[str], limit: int = CHUNK) -> Iterator[tuple[int, int]]:
    """Ranges of rows whose texts have about ``limit`` code points; one longer text is a chunk alone."""
    begin = size = 0
    for i, text in enumerate(texts):
        if size and size + len(text) > limit:
            yield begin, i
            begin, size = i, 0
        size += len(text)
    if begin < len(texts):
        yield begin, len(texts)


def codepoints(texts: list[str]) -> tuple[str, np.ndarray, np.ndarray]:
    """The joined text, its code points, and the offset of each document (one more than documents)."""
    joined = "".join(texts)
    offsets = np.zeros(len(texts) + 1, np.int64)
    np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)), out=offsets[1:])
    return joined, np.frombuffer(joined.encode("utf-32-le"), np.uint32), offsets


def pretokens(cp: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the pre-tokens of byte-level BPE: contractions, then runs of
    letters, numbers or other marks with one leading space, then white space."""
    n = len(cp)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    cls = char_classes()[cp]
    first = np.zeros(n + 1, bool)
    first[offsets] = True
    start = first.copy()
    start[1:n] |= cls[1:] != cls[:-1]
    # the last white space before other text stands alone, or joins that text if it is a space
    last = np.flatnonzero((cls[:-1] == SPACE) & (cls[1:] != SPACE) & ~first[1:n])
    start[last] = True
    start[last + 1] = cp[last] != 0x20
    # contractions begin at an apostrophe that starts a token
    quote = np.flatnonzero((cp == 0x27) & start[:n])
    if len(quote):
        padded = np.concatenate([cp, np.zeros(3, np.uint32)])
        one, two = padded[quote + 1], padded[quote + 2]
        same1 = ~first[np.minimum(quote + 1, n)]
        same2 = same1 & ~first[np.minimum(quote + 2, n)]
        short = same1 & np.isin(one, [ord(c) for c in "stmd"])
        pair = same2 & (((one == ord("r")) | (one == ord("v"))) & (two == ord("e")) | (one == ord("l")) & (two == ord("l")))
        start[quote[short | pair] + 1] = False
        start[quote[short] + 2] = True
        start[quote[pair] + 3] = True
    at = np.flatnonzero(start[:n])
    return at, np.append(at[1:], n)


_powers: dict[str, np.ndarray] = {}


def power_arrays(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The powers of the base and of its inverse, n of them at least."""
    if len(_powers.get("up", ())) < n:
        size = max(n, CHUNK + (CHUNK >> 2))
        for name, base in (("up", BASE), ("down", _INV)):
            steps = np.full(size, base, np.uint64)
            steps[0] = 1
            _powers[name] = np.cumprod(steps, dtype=np.uint64)
    return _powers["up"], _powers["down"]


def span_hashes(joined: str, cp: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of the spans from one prefix array; equal strings have equal hashes."""
    up, down = power_arrays(len(cp) + 1)
    prefix = np.zeros(len(cp) + 1, np.uint64)
    value = (cp.astype(np.uint64) + np.uint64(0x51ED27)) * np.uint64(0xD6E8FEB86659FD93)
    value ^= value >> np.uint64(29)
    np.cumsum(value * up[: len(cp)], out=prefix[1:])
    out = (prefix[ends] - prefix[starts]) * down[starts]
    out ^= out >> np.uint64(31)
    for i in np.flatnonzero(ends - starts > LONG_SPAN):
        digest = hashlib.blake2b(joined[starts[i] : ends[i]].encode(), digest_size=8).digest()
        out[i] = int.from_bytes(digest, "little")
    return out


def distinct(values: np.ndarray) -> np.ndarray:
    """Sorted distinct values, by sorting (numpy's own looks them up in a hash table, which is slower here)."""
    ordered = np.sort(values)
    keep = np.ones(len(ordered), bool)
    np.not_equal(ordered[1:], ordered[:-1], out=keep[1:])
    return ordered[keep]


class SpanTable:
    """Numbers by 64-bit hash, in open addressing, found and added for whole arrays at once."""

    def __init__(self, slots: int = 1 << 16):
        self.count = 0
        self.keys = np.zeros(slots, np.uint64)  # 0 marks a free slot
        self.values = np.zeros(slots, np.int32)

    def _slots(self, keys: np.ndarray) -> np.ndarray:
        shift = np.uint64(65 - len(self.keys).bit_length())
        return (keys * np.uint64(0x9E6C63D0876A9A35) >> shift).astype(np.int64)

    def find(self, hashes: np.ndarray) -> np.ndarray:
        """The number of each hash, or -1."""
        keys = np.maximum(hashes, np.uint64(1))
        slot = self._slots(keys)
        seen = self.keys[slot]
        out = np.where(seen == keys, self.values[slot], np.int32(-1))
        left = np.flatnonzero((seen != keys) & (seen != 0))
        while len(left):
            slot[left] = slot[left] + 1 & len(self.keys) - 1
            seen = self.keys[slot[left]]
            hit = seen == keys[left]
            out[left[hit]] = self.values[slot[left[hit]]]
            left = left[~hit & (seen != 0)]
        return out

    def add(self, hashes: np.ndarray, values: np.ndarray) -> None:
        """Hashes must be distinct and new."""
        self.count += len(hashes)
        if 2 * self.count > len(self.keys):
            used = np.flatnonzero(self.keys)
            held, numbers = self.keys[used], self.values[used]
            size = 1 << (2 * self.count).bit_length()
            self.keys, self.values = np.zeros(size, np.uint64), np.zeros(size, np.int32)
            self._seat(held, numbers)
        self._seat(np.maximum(hashes, np.uint64(1)), values.astype(np.int32))

    def _seat(self, keys: np.ndarray, values: np.ndarray) -> None:
        slot = self._slots(keys)
        while len(keys):
            free = self.keys[slot] == 0
            self.keys[slot[free]] = keys[free]  # of several for one slot the last one stays
            won = free & (self.keys[slot] == keys)
            self.values[slot[won]] = values[won]
            keys, values, slot = keys[~won], values[~won], slot[~won] + 1 & len(self.keys) - 1


class Chunk:
    """The pre-tokens of some texts and their hashes, found once for all that use them."""

    def __init__(self, texts: list[str]):
        self.joined, self.cp, self.offsets = codepoints(texts)
        self.starts, self.ends = pretokens(self.cp, self.offsets)
        self.hashes = span_hashes(self.joined, self.cp, self.starts, self.ends)
        #: Pre-tokens before each text (one more than texts).
        self.first = np.searchsorted(self.starts, self.offsets)


def spread(pool: np.ndarray, begin: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Concatenate the slices pool[begin:begin+length]; also where each ends up (one more than slices)."""
    where = np.zeros(len(begin) + 1, np.int64)
    np.cumsum(length, out=where[1:])
    index = np.repeat(begin - where[:-1], length)
    index += np.arange(where[-1])
    return pool[index], where
