"""How many of many sorted keys a function puts below a cut, and which values lie in a window.

Every count is exact, but few hashes are made in full: a linear function's values are compared as
64-bit fractions, a tabulation's by their 16 upper bits, and only keys too near to the cut to tell are
hashed. Keys that fill blocks of 256 take a table's values as whole rows.
"""

from __future__ import annotations

import struct

import numpy as np

from tallysieve.functions.families import TURNED, XXH, hash_numpy, many_parts
from tallysieve.functions.seeds import PRIME, HashSpec, coefficients

#: Keys of a piece: its values stay in a core's cache, and sorted keys of a piece share most characters.
PIECE = 1 << 14
#: Keys whose mixed words are made at once: calls cost more than what a core's cache saves.
WIDE = 1 << 15
#: Rows of 256 keys that are compared at once, by 16 bits or by 8.
ROWS, BYTE_ROWS = 128, 512
#: Slots for each key up to which rows of 256 are cheaper than single keys.
SLOTS = 6
#: Functions whose tables are filled together.
TOGETHER = 32
WORD = 1 << 64


def line_of(spec: HashSpec) -> tuple[int, int, int, int] | None:
    """(modulus, a, b, shift) of a family whose values are ((a x + b) mod modulus) >> shift."""
    if spec.family == "mulmodprime":
        return PRIME, *coefficients(spec, 2, PRIME), 0
    if spec.family == "mulshift":
        bits, shift = (64, 32) if spec.option("variant", "w32") == "w32" else (128, 67)
        return 1 << bits, *coefficients(spec, 2, 1 << bits), shift
    return None


class Block:
    """Sorted keys, and what of them all functions of a family share; made when it is first asked for."""

    def __init__(self, keys: np.ndarray):
        self.keys = np.ascontiguousarray(keys, np.int64)
        self.x = self.keys.view(np.uint64)
        self._held: dict[str, object] = {}

    def __len__(self) -> int:
        return len(self.keys)

    def once(self, name: str, make):
        if name not in self._held:
            self._held[name] = make()
        return self._held[name]

    def pieces(self) -> range:
        return range(0, len(self.keys), PIECE)

    def one_sign(self) -> bool:
        return bool(self.keys[0] >= 0 or self.keys[-1] < 0)

    def offsets(self) -> list[tuple[int, int, int, list[np.ndarray]]]:
        """Of each piece: where it begins, its first key, its largest offset, and the offsets (as two limbs if they are wide)."""

        def make():
            out = []
            for i in self.pieces():
                off = self.x[i : i + PIECE] - self.x[i]
                wide = int(off[-1]) >= 1 << 38
                out.append((i, int(self.x[i]), int(off[-1]), [off & np.uint64(0xFFFFFFFF), off >> np.uint64(32)] if wide else [off]))
            return out

        return self.once("offsets", make)

    def mixed(self) -> np.ndarray:
        """The part of XXH64 that comes before its seed."""
        return self.once("mixed", lambda: TURNED(TURNED(self.x * XXH[1], 31) * XXH[0], 27))

    def rows(self):
        """(prefixes, slots taken or nothing if all are) where keys fill blocks of 256 well enough, else nothing."""

        def make():
            if (self.keys[1:] == self.keys[:-1]).any():
                return None
            prefix = self.keys >> 8
            begin = np.flatnonzero(np.diff(prefix, prepend=prefix[0] - 1))
            if 256 * len(begin) > SLOTS * len(prefix):
                return None
            if 256 * len(begin) == len(prefix):
                return prefix[begin], None
            taken = np.zeros((len(begin), 256), bool)
            taken[np.repeat(np.arange(len(begin)), np.diff(np.append(begin, len(prefix)))), self.keys & 255] = True
            return prefix[begin], taken

        return self.once("rows", make)

    def row_characters(self) -> list[np.ndarray]:
        """The seven characters of the prefixes of ``rows``; one entry if all share it."""

        def make():
            made = [(self.rows()[0] >> 8 * i & 255).astype(np.intp) for i in range(7)]
            return [ch[:1] if (ch == ch[0]).all() else ch for ch in made]

        return self.once("row_characters", make)

    def pairs(self) -> list[np.ndarray]:
        """The four 16-bit characters of each key, as indices."""
        return self.once("pairs", lambda: [(self.x >> np.uint64(16 * i) & np.uint64(0xFFFF)).astype(np.intp) for i in range(4)])


def _plain(spec: HashSpec, keys: np.ndarray, low: int, high: int, parts=None) -> tuple[int, np.ndarray]:
    below, inside = 0, []
    for i in range(0, len(keys), PIECE):
        h = hash_numpy(spec, keys[i : i + PIECE], parts)
        below += int(np.count_nonzero(h < low))
        if high > low:
            inside.append(h[(h >= low) & (h < high)])
    return below, np.concatenate(inside) if inside else np.zeros(0, np.int64)


def _bits(value: int) -> float:
    """The double whose bits are those of a word below 2^62: such doubles are in the order of their bits, and numpy compares them faster than integers."""
    return struct.unpack("<d", struct.pack("<Q", value))[0]


def _linear(spec: HashSpec, block: Block, low: int, high: int) -> tuple[int, np.ndarray]:
    """Values as fractions of 2^64 that are at most ``error`` too small."""
    m, a, b, shift = line_of(spec)
    scale = [a * WORD // m % WORD, (a << 32) * WORD // m % WORD]
    below, left = 0, []
    buffer, other, halved = (np.empty(PIECE, np.uint64) for _ in range(3))
    two = np.uint64(2)
    for i, first, most, limbs in block.offsets():
        error = 0 if m == WORD else 3 + sum(int(limb.max()) for limb in limbs) if len(limbs) > 1 else 3 + most
        start = ((a * first + b) % m) * WORD // m
        v = np.multiply(limbs[0], np.uint64(scale[0]), out=buffer[: len(limbs[0])])
        if len(limbs) > 1:
            v += np.multiply(limbs[1], np.uint64(scale[1]), out=other[: len(v)])
        v += np.uint64(start)
        near, far = (low << shift) * WORD // m - error, -(-(high << shift) * WORD // m)
        d = np.right_shift(v, two, out=halved[: len(v)]).view(np.float64)
        # a quarter of the words' precision is left out: what lies in the quarter of the cut is too near to tell as well
        sure = 0 if near <= 0 else int(np.count_nonzero(d < _bits(near >> 2)))
        below += sure
        near = near >> 2 << 2
        near, far = max(near, 0), min(far, WORD - 1)
        some = int(np.count_nonzero(d <= _bits(far >> 2))) > sure
        if some or (error and int(v.max()) >= WORD - error):
            open_ = (v >= np.uint64(near)) & (v <= np.uint64(far))
            if error:
                open_ |= v >= np.uint64(max(near, WORD - error))
            left.append(i + np.flatnonzero(open_))
    return _with_rest(spec, block.keys[np.concatenate(left)] if left else block.keys[:0], low, high, below)


def _with_rest(spec: HashSpec, keys: np.ndarray, low: int, high: int, below: int, parts=None) -> tuple[int, np.ndarray]:
    """Add what the full hashes of the keys say that were too near to tell."""
    if not len(keys):
        return below, np.zeros(0, np.int64)
    more, inside = _plain(spec, keys, low, high, parts)
    return below + more, inside


def _places(flags: np.ndarray) -> np.ndarray:
    """``np.flatnonzero`` where few flags are set: eight of them are looked at together."""
    flags = flags.reshape(-1)
    end = len(flags) & ~7
    words = np.flatnonzero(flags[:end].view(np.uint64) != 0)
    at = np.flatnonzero(flags[:end].reshape(-1, 8)[words])
    return np.concatenate([(words[at >> 3] << 3) + (at & 7), end + np.flatnonzero(flags[end:])])


def _fastmix(specs: list[HashSpec], block: Block, cuts: list[tuple[int, int]]) -> list[tuple[int, np.ndarray]]:
    """All functions on a piece before the next one is read."""
    import xxhash

    p1, p2, p3, p4 = XXH
    z = block.mixed()
    size = min(WIDE, len(z))
    h_, s_, f_, g_ = np.empty(size, np.uint64), np.empty(size, np.uint64), np.empty(size, bool), np.empty(size, bool)
    r33, r29, two = np.uint64(33), np.uint64(29), np.uint64(2)
    plans = []
    for spec, (low, high) in zip(specs, cuts, strict=True):
        first = (xxhash.xxh64_intdigest(struct.pack("<q", spec.seed), 42) + 0x27D4EB2F165667C5 + 8) % WORD
        near, far = low >> 29 << 30, (high >> 29) + 1 << 30
        plans.append((np.uint64((first << 27 | first >> 37) % WORD), near, far, _bits(near), _bits(far)))
    below, rest = [0] * len(specs), [[] for _ in specs]
    for i in range(0, len(z), WIDE):
        part = z[i : i + WIDE]
        h, s, f, g = (x[: len(part)] for x in (h_, s_, f_, g_))
        end = len(part) & ~7
        eights, d, under, upto = h[:end].reshape(-1, 8), s.view(np.float64), f[:end].view(np.uint64), g[:end].view(np.uint64)
        for at, (turned, _, _, near, far) in enumerate(plans):
            np.bitwise_xor(part, turned, out=h)
            np.multiply(h, p1, out=h)
            np.add(h, p4, out=h)
            np.right_shift(h, r33, out=s)
            np.bitwise_xor(h, s, out=h)
            np.multiply(h, p2, out=h)
            np.right_shift(h, r29, out=s)
            np.bitwise_xor(h, s, out=h)
            np.multiply(h, p3, out=h)
            # the last step leaves the upper half as it is: only values that share it with a cut need that step
            np.right_shift(h, two, out=s)
            np.less(d, near, out=f)
            np.less(d, far, out=g)
            below[at] += int(np.count_nonzero(f))
            rest[at].append(eights[np.flatnonzero(under != upto)].ravel())  # eight words that hold such a value
            if end < len(part):
                rest[at].append(h[end:].copy())
    out = []
    for (_, near, far, _, _), (low, high), n, words in zip(plans, cuts, below, rest, strict=True):
        h = np.concatenate(words) if words else np.zeros(0, np.uint64)
        h = h[((h >> two) >= np.uint64(near)) & ((h >> two) < np.uint64(far))]  # the others are above, or counted
        h = (h ^ h >> np.uint64(32)) >> np.uint64(3)
        n += int(np.count_nonzero(h < np.uint64(low)))
        out.append((n, h[(h >= np.uint64(low)) & (h < np.uint64(high))].astype(np.int64)))
    return out


def _upper(words: np.ndarray, shift: int = 45) -> np.ndarray:
    return (words >> np.uint64(shift)).astype(np.uint16 if shift == 45 else np.uint8)


def _row_words(parts: dict, block: Block) -> np.ndarray:
    """What the prefixes of rows give to their words, for each row."""
    word = np.zeros(len(block.rows()[0]), np.uint64)
    for table, ch in zip(parts["first"][1:], block.row_characters(), strict=True):
        word ^= table[ch]
    return word


def _permuted_rows(parts: dict, block: Block, low: int, high: int) -> tuple[int, np.ndarray]:
    """Permuted tabulation where keys fill blocks of 256: how often two upper characters meet is the product of how many
    rows and how many of the 256 symbols have them; only keys with the upper characters of the window are made."""
    prefix, taken = block.rows()
    word, own, finish = _row_words(parts, block), parts["first"][0], parts["finish"]
    at, symbols = (own >> np.uint64(53)).astype(np.intp), np.arange(256)
    before = np.argsort(symbols ^ (finish >> np.uint64(53)).astype(np.intp))  # the symbol that each becomes
    a, b = low >> 53, min(high >> 53, 255)
    below, inside = 0, []

    def add(h: np.ndarray) -> None:
        nonlocal below
        below += int(np.count_nonzero(h < np.uint64(low)))
        inside.append(h[(h >= np.uint64(low)) & (h < np.uint64(high))].astype(np.int64))

    if taken is not None:
        full = block.once("full", lambda: taken.all(axis=1))
        h = word[~full][:, None] ^ own[None, :]
        h ^= finish[(h >> np.uint64(53)).astype(np.intp)]
        add(h[taken[~full]])
        word = word[full]
    top = (word >> np.uint64(53)).astype(np.intp)
    rows, columns = np.bincount(top, minlength=256), np.bincount(at, minlength=256)
    below += int((rows[:, None] * columns[symbols[:, None] ^ before[None, :a]]).sum())
    order, begin = np.argsort(at, kind="stable"), np.cumsum(columns) - columns
    for x in before[a : b + 1].tolist():
        want = top ^ x
        many = columns[want]
        there = np.repeat(np.arange(len(word)), many)
        place = np.arange(len(there)) + np.repeat(begin[want] - (np.cumsum(many) - many), many)
        add(word[there] ^ own[order[place]] ^ finish[x])
    return below, np.concatenate(inside) if inside else np.zeros(0, np.int64)


def _in_rows(spec: HashSpec, parts: dict, block: Block, low: int, high: int) -> tuple[int, np.ndarray]:
    """Tabulation where keys fill blocks of 256: the upper bits of a block are a row of one table, or of a few, by its prefix.
    For a window, whose values are made anyway, 8 of these bits will do."""
    if low < high and spec.family == "permtab":
        return _permuted_rows(parts, block, low, high)
    prefix, taken = block.rows()
    first = parts["first"]
    word = _row_words(parts, block)
    shift = 53 if low < high and (high >> 53) - (low >> 53) <= 1 else 45
    kind, step = (np.uint8, BYTE_ROWS) if shift == 53 else (np.uint16, ROWS)
    symbols = np.arange(256)
    top = _upper(word, shift)
    if spec.family == "mixedtab":
        derived = np.zeros(len(prefix), np.uint64)
        for table, ch in zip(parts["derived"][1:], block.row_characters(), strict=True):
            derived ^= table[ch]
        own = parts["derived"][0]
        tables = []
        for j, table in enumerate(parts["last"]):
            at = (own >> np.uint64(8 * j) & np.uint64(255)).astype(np.intp)
            tables.append((_upper(table, shift)[symbols[:, None] ^ at[None, :]], (derived >> np.uint64(8 * j) & np.uint64(255)).astype(np.intp)))
        tables[0] = (tables[0][0] ^ _upper(first[0], shift)[None, :], tables[0][1])
    elif spec.family == "permtab":
        own, pi = _upper(first[0]), symbols ^ (parts["finish"] >> np.uint64(53)).astype(np.intp)
        tables = [(pi[(own >> 8)[None, :] ^ symbols[:, None]].astype(np.uint16) << 8 | own[None, :] & 255, (top >> 8).astype(np.intp))]
        top = top & 255
    else:
        tables = [(_upper(first[0], shift)[None, :], np.zeros(len(prefix), np.intp))]
    a, b = low >> shift, min(high >> shift, (1 << 61 - shift) - 1)
    below, left = 0, []
    v_, w_ = np.empty((step, 256), kind), np.empty((step, 256), kind)
    for i in range(0, len(prefix), step):
        there = slice(i, i + step)
        many = min(step, len(prefix) - i)
        v, w = v_[:many], w_[:many]
        for j, (table, at) in enumerate(tables):
            np.take(table, at[there], axis=0, out=w if j else v, mode="clip")
            if j:
                v ^= w
        v ^= top[there, None]
        under, near = v < kind(a), v <= kind(b)
        if taken is not None:
            under &= taken[there]
            near &= taken[there]
        sure = int(np.count_nonzero(under))
        below += sure
        if int(np.count_nonzero(near)) > sure:
            near ^= under  # whatever is below the cut is not above the window
            at = _places(near)
            left.append((prefix[i + (at >> 8)] << 8) + (at & 255))
    return _with_rest(spec, np.concatenate(left) if left else block.keys[:0], low, high, below, parts)


def _by_pairs(spec: HashSpec, parts: dict, block: Block, low: int, high: int) -> tuple[int, np.ndarray]:
    """Tabulation of any keys: tables of two characters each, which hold the upper bits and what the finish needs."""
    mixed = spec.family == "mixedtab"
    indices, x = block.pairs(), block.x
    tables = []
    for i, index in enumerate(indices):
        def of(t):  # noqa: ANN001, ANN202
            return (t[2 * i + 1][:, None] ^ t[2 * i][None, :]).ravel()  # noqa: B023

        if int(x[0]) >> 16 * i == int(x[-1]) >> 16 * i:  # all keys share it: one entry will do
            lo, hi = int(index[0]) & 255, int(index[0]) >> 8
            pick = lambda t: t[2 * i + 1][hi] ^ t[2 * i][lo]  # noqa: B023, E731
            word = int(pick(parts["first"])) >> 45
            tables.append(word << 32 | int(pick(parts["derived"])) if mixed else word)
        elif mixed:
            tables.append(of(parts["first"] >> np.uint64(45) << np.uint64(32) | parts["derived"]))
        else:
            tables.append(of(_upper(parts["first"])))
    kind = np.uint64 if mixed else np.uint16
    if mixed:
        upper = [_upper(t) for t in parts["last"]]
        finish = [(upper[2 * j + 1][:, None] ^ upper[2 * j][None, :]).ravel() for j in range(2)]
    elif spec.family == "permtab":
        symbols = np.arange(256, dtype=np.uint16)
        pi = symbols ^ (parts["finish"] >> np.uint64(53)).astype(np.uint16)
        finish = [(pi[:, None] << 8 | symbols[None, :]).ravel()]
    a, b = low >> 45, high >> 45
    below, left = 0, []
    v_, w_, t_, u_ = np.empty(PIECE, kind), np.empty(PIECE, kind), np.empty(PIECE, np.uint16), np.empty(PIECE, np.uint16)
    for i in block.pieces():
        end = min(i + PIECE, len(x))
        v, w, t, u = (y[: end - i] for y in (v_, w_, t_, u_))
        fixed, begun = 0, False
        for j, table in enumerate(tables):
            if isinstance(table, int):
                fixed ^= table
            elif int(x[i]) >> 16 * j == int(x[end - 1]) >> 16 * j:
                fixed ^= int(table[indices[j][i]])
            else:
                np.take(table, indices[j][i:end], out=w if begun else v, mode="clip")
                if begun:
                    v ^= w
                begun = True
        if begun:
            v ^= kind(fixed)
        else:
            v[:] = kind(fixed)
        if mixed:
            chars = v.view(np.uint16).reshape(-1, 4)  # little-endian: two derived characters each, then the upper bits
            np.take(finish[0], chars[:, 0], out=t, mode="clip")
            np.take(finish[1], chars[:, 1], out=u, mode="clip")
            t ^= u
            t ^= chars[:, 2]
        elif spec.family == "permtab":
            np.take(finish[0], v, out=t, mode="clip")
        else:
            t[:] = v
        under, near = t < np.uint16(a), t <= np.uint16(b)
        sure = int(np.count_nonzero(under))
        below += sure
        if int(np.count_nonzero(near)) > sure:
            left.append(i + np.flatnonzero(near & ~under))
    return _with_rest(spec, block.keys[np.concatenate(left)] if left else block.keys[:0], low, high, below, parts)


def _by_upper_bits(spec: HashSpec) -> bool:
    return spec.option("c", 8) == 8 and spec.option("d", 4) == 4 and spec.option("permuted", "high") == "high"


def windows(specs: list[HashSpec], block: Block, cuts: list[tuple[int, int]], held: list[dict[str, object] | None] | None = None) -> list[tuple[int, np.ndarray]]:
    """Of each function how many keys have values below the first cut, and the values from there up to the second, in no order; held are the functions' tables, if they are there already."""
    out = []
    for begin in range(0, len(specs), TOGETHER):
        own = specs[begin : begin + TOGETHER]
        if len(block) and all(s.family == "fastmix" and s.option("bits", 64) == 64 and high < s.range for s, (_, high) in zip(own, cuts[begin : begin + TOGETHER], strict=True)):
            out += _fastmix(own, block, cuts[begin : begin + TOGETHER])
            continue
        parts = held[begin : begin + TOGETHER] if held else many_parts(own)
        for spec, part, (low, high) in zip(own, parts, cuts[begin : begin + TOGETHER], strict=True):
            if not len(block):
                out.append((0, np.zeros(0, np.int64)))
            elif low == high == spec.range:
                out.append((len(block), np.zeros(0, np.int64)))
            elif high >= spec.range or spec.family in ("digest", "poly", "ideal"):
                out.append(_plain(spec, block.keys, low, high, part))
            elif line_of(spec) and block.one_sign():
                out.append(_linear(spec, block, low, high))
            elif spec.family == "fastmix" and spec.option("bits", 64) == 64:
                out += _fastmix([spec], block, [(low, high)])
            elif part is not None and _by_upper_bits(spec):
                out.append((_in_rows if block.rows() is not None else _by_pairs)(spec, part, block, low, high))
            else:
                out.append(_plain(spec, block.keys, low, high, part))
    return out


def counts_below(specs: list[HashSpec], block: Block, cuts: list[int]) -> list[int]:
    return [below for below, _ in windows(specs, block, [(c, c) for c in cuts])]
