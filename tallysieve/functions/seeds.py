"""Seeds, hash specifications and the random tables that a specification fixes.

A specification is plain data: parties that hold equal JSON hold the same function.
Every coefficient comes from SHA-256 of (family, seed, role, index), so no process state
matters. Table words are the values of a random polynomial of degree 100 modulo 2^61 - 1.
"""

from __future__ import annotations

import hashlib
import json
from dataclasses import asdict, dataclass, field
from functools import lru_cache

import numpy as np

PRIME = (1 << 61) - 1
#: Size of the range of each family's values; a value h stands for the fraction (h + 1) / range.
RANGES = {"simpletab": 1 << 61, "permtab": 1 << 61, "mixedtab": 1 << 61, "mulmodprime": PRIME, "poly": PRIME, "mulshift": 1 << 61, "fastmix": 1 << 61, "digest": 1 << 60, "ideal": 1 << 61}
#: What is known of each family, for reports.
PROPERTIES = {
    "simpletab": "three-independent, tails weaker than with a finish",
    "permtab": "strongly concentrated, added error u^-c",
    "mixedtab": "strongly concentrated, added error u^-c",
    "mulmodprime": "strongly universal only",
    "mulshift": "strongly universal only",
    "poly": "independent up to its degree plus one",
    "fastmix": "none proven",
    "digest": "none proven",
    "ideal": "fully random",
}


@dataclass(frozen=True)
class HashSpec:
    """One hash function: a family, a seed and the family's options."""

    family: str
    seed: int
    options: tuple[tuple[str, object], ...] = field(default=())

    @classmethod
    def of(cls, family: str, seed: int, **options) -> HashSpec:
        if family not in RANGES:
            raise ValueError(f"no such family: {family}")
        return cls(family, seed, tuple(sorted(options.items())))

    def option(self, name: str, default):
        return dict(self.options).get(name, default)

    @property
    def range(self) -> int:
        if self.family == "mulshift" and self.option("variant", "w32") == "w32":
            return 1 << 32
        return RANGES[self.family]

    def threshold(self, p: float) -> int:
        """The integer t such that h < t samples with probability p, up to one part in the range."""
        return max(0, min(self.range, int(p * self.range)))

    def to_json(self) -> str:
        return json.dumps(asdict(self) | {"options": dict(self.options)}, sort_keys=True)

    @classmethod
    def from_json(cls, text: str) -> HashSpec:
        held = json.loads(text)
        return cls.of(held["family"], held["seed"], **held["options"])


def repeat(spec: HashSpec, r: int) -> list[HashSpec]:
    """r independent functions of one family; the first is the given one."""
    derived = lambda i: int.from_bytes(hashlib.sha256(f"repeat/{spec.seed}/{i}".encode()).digest()[:6], "big")
    return [spec, *(HashSpec(spec.family, derived(i), spec.options) for i in range(1, r))]


def require_same(*specs: HashSpec) -> HashSpec:
    """Sketches of different functions must not meet."""
    if len(set(specs)) != 1:
        raise ValueError("sketches of different hash functions cannot be combined")
    return specs[0]


def draw(family: str, seed: int, role: str, index: int, bound: int) -> int:
    """A uniform integer below ``bound`` (bias below 2^-120)."""
    digest = hashlib.sha256(f"{family}/{seed}/{role}/{index}".encode()).digest()
    return int.from_bytes(digest, "big") % bound


def mulmod(a: np.ndarray, b: np.ndarray | np.uint64) -> np.ndarray:
    """a * b modulo 2^61 - 1, for unsigned arrays below it."""
    low31, low30, m = np.uint64((1 << 31) - 1), np.uint64((1 << 30) - 1), np.uint64(PRIME)
    a1, a0, b1, b0 = a >> np.uint64(31), a & low31, b >> np.uint64(31), b & low31
    middle = a1 * b0 + a0 * b1
    low = a0 * b0
    total = (a1 * b1 << np.uint64(1)) + (middle >> np.uint64(30)) + ((middle & low30) << np.uint64(31)) + (low & m) + (low >> np.uint64(61))
    total = (total & m) + (total >> np.uint64(61))
    return np.where(total >= m, total - m, total)


def addmod(a: np.ndarray, b: np.ndarray | np.uint64) -> np.ndarray:
    total = a + b
    return np.where(total >= np.uint64(PRIME), total - np.uint64(PRIME), total)


def polynomial_values(family: str, seed: int, count: int, degree: int = 100) -> np.ndarray:
    """Values at 1, 2, 3, ... of a random polynomial modulo 2^61 - 1."""
    points = np.arange(1, count + 1, dtype=np.uint64)
    out = np.full(count, draw(family, seed, "table", degree, PRIME), np.uint64)
    for i in range(degree - 1, -1, -1):
        out = addmod(mulmod(out, points), np.uint64(draw(family, seed, "table", i, PRIME)))
    return out


LIMB = 21


@lru_cache(maxsize=8)
def _power_limbs(first: int, count: int, degree: int) -> list[np.ndarray]:
    """The powers 0 .. degree of ``count`` points modulo 2^61 - 1, as three matrices of 21-bit limbs."""
    points = np.arange(first, first + count, dtype=np.uint64)
    powers = np.ones((count, degree + 1), np.uint64)
    for i in range(1, degree + 1):
        powers[:, i] = mulmod(powers[:, i - 1], points)
    return _limbs(powers)


def _limbs(x: np.ndarray) -> list[np.ndarray]:
    return [(x >> np.uint64(LIMB * i) & np.uint64((1 << LIMB) - 1)).astype(np.float64) for i in range(3)]


def polynomial_values_many(family: str, seeds: list[int], count: int, degree: int = 100, block: int = 8192) -> np.ndarray:
    """``polynomial_values`` of several seeds, a row for each: products of matrices of limbs, whose
    sums stay below 2^53 and so are exact; powers of two turn 61-bit words round."""
    held = _limbs(np.array([[draw(family, s, "table", i, PRIME) for s in seeds] for i in range(degree + 1)], np.uint64).reshape(degree + 1, len(seeds)))
    out = np.empty((len(seeds), count), np.uint64)
    for begin in range(0, count, block):
        powers = _power_limbs(1 + begin, min(block, count - begin), degree)
        total = np.zeros((len(powers[0]), len(seeds)), np.uint64)
        for s in range(5):
            part = sum(powers[i] @ held[s - i] for i in range(3) if 0 <= s - i < 3).astype(np.uint64)
            turn = LIMB * s % 61
            total += part if not turn else (part << np.uint64(turn) & np.uint64(PRIME)) + (part >> np.uint64(61 - turn))
        total = (total & np.uint64(PRIME)) + (total >> np.uint64(61))
        out[:, begin : begin + block] = np.where(total >= np.uint64(PRIME), total - np.uint64(PRIME), total).T
    return out


@lru_cache(maxsize=256)
def word_tables(family: str, seed: int, tables: int, bits: int) -> np.ndarray:
    """``tables`` tables of 2^bits random 61-bit words."""
    size = 1 << bits
    return polynomial_values(family, seed, tables * size).reshape(tables, size)


@lru_cache(maxsize=256)
def permutation(family: str, seed: int, bits: int) -> np.ndarray:
    """A random permutation of 0 .. 2^bits - 1: the order of random words (ties by place)."""
    words = polynomial_values(f"{family}-permutation", seed, 1 << bits)
    return np.argsort(words, kind="stable").astype(np.int64)


def coefficients(spec: HashSpec, count: int, bound: int) -> list[int]:
    return [draw(spec.family, spec.seed, "coefficient", i, bound) for i in range(count)]


def table_bytes(c: int, bits: int, extra: int = 1) -> int:
    """Memory of a tabulation family's tables of 64-bit words."""
    return (c + extra) * (1 << bits) * 8
