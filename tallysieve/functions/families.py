"""The hash families as Catalyst expressions, and the same in numpy.

A table is a folded array literal inside the expression, so it travels with the task and
stays in a core's cache (8-bit characters: 9 tables, 18 KB). Products are made of limbs that
stay below 2^63, since bigint overflow is an error under ANSI rules.
"""

from __future__ import annotations

import hashlib
import struct
from collections.abc import Callable

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tallysieve.functions.seeds import PRIME, HashSpec, addmod, coefficients, draw, mulmod, permutation, polynomial_values, polynomial_values_many, word_tables

_M = PRIME


# --- tables -----------------------------------------------------------------------------


def tabulation_parts(spec: HashSpec) -> dict[str, object]:
    """The tables of a tabulation family: of the characters, and of its finish."""
    c = spec.option("c", 8)
    bits = 64 // c
    if spec.family == "mixedtab":
        d = spec.option("d", 4)
        words = word_tables("mixedtab", spec.seed, 2 * c + d, bits)
        return {"c": c, "bits": bits, "d": d, "first": words[:c], "derived": words[c : 2 * c] & np.uint64((1 << d * bits) - 1), "last": words[2 * c :]}
    words = word_tables(spec.family, spec.seed, c + 1, bits)
    out: dict[str, object] = {"c": c, "bits": bits, "first": words[:c]}
    if spec.family == "permtab":
        where = spec.option("permuted", "high")
        symbols = np.arange(1 << bits)
        if where == "mix":
            out |= {"shift": 0, "finish": words[c]}
        else:
            shift = 61 - bits if where == "high" else 0
            out |= {"shift": shift, "finish": (symbols ^ permutation("permtab", spec.seed, bits)).astype(np.uint64) << np.uint64(shift)}
    return out


def _literal(table: np.ndarray) -> Column:
    return F.split(F.lit(",".join(map(str, table.tolist()))), ",").cast("array<bigint>")


def _character(x: Column, i: int, bits: int) -> Column:
    shifted = F.shiftrightunsigned(x, bits * i) if i else x
    return shifted.bitwiseAND(F.lit((1 << bits) - 1)).cast("int")


def _xor_all(parts: list[Column]) -> Column:
    out = parts[0]
    for part in parts[1:]:
        out = out.bitwiseXOR(part)
    return out


def _tabulated(spec: HashSpec, x: Column) -> Column:
    parts = tabulation_parts(spec)
    bits = parts["bits"]
    characters = [_character(x, i, bits) for i in range(parts["c"])]
    word = _xor_all([F.get(_literal(t), ch) for t, ch in zip(parts["first"], characters, strict=True)])
    if spec.family == "mixedtab":
        derived = _xor_all([F.get(_literal(t), ch) for t, ch in zip(parts["derived"], characters, strict=True)])
        return _xor_all([word, *(F.get(_literal(t), _character(derived, j, bits)) for j, t in enumerate(parts["last"]))])
    if spec.family == "permtab":
        symbol = F.shiftrightunsigned(word, parts["shift"]).bitwiseAND(F.lit((1 << bits) - 1)).cast("int")
        return word.bitwiseXOR(F.get(_literal(parts["finish"]), symbol))
    return word


# --- products ---------------------------------------------------------------------------


def _reduced(x: Column) -> Column:
    """Modulo 2^61 - 1; the bits of any x are taken as unsigned."""
    return (x.bitwiseAND(F.lit(_M)) + F.shiftrightunsigned(x, 61)) % F.lit(_M)


def _mulmod(a: int, x: Column) -> Column:
    """a * x modulo 2^61 - 1 for x below it, by 31-bit and 30-bit limbs."""
    a1, a0 = a >> 31, a & (1 << 31) - 1
    x1, x0 = F.shiftrightunsigned(x, 31), x.bitwiseAND(F.lit((1 << 31) - 1))
    middle = F.lit(a1) * x0 + F.lit(a0) * x1
    low = F.lit(a0) * x0
    low = low.bitwiseAND(F.lit(_M)) + F.shiftrightunsigned(low, 61)
    return F.lit(2) * (F.lit(a1) * x1) + F.shiftrightunsigned(middle, 30) + F.shiftleft(middle.bitwiseAND(F.lit((1 << 30) - 1)), 31) + low


def _mulmod_columns(a: Column, x: Column) -> Column:
    a1, a0 = F.shiftrightunsigned(a, 31), a.bitwiseAND(F.lit((1 << 31) - 1))
    x1, x0 = F.shiftrightunsigned(x, 31), x.bitwiseAND(F.lit((1 << 31) - 1))
    middle = a1 * x0 + a0 * x1
    low = a0 * x0
    low = low.bitwiseAND(F.lit(_M)) + F.shiftrightunsigned(low, 61)
    return F.lit(2) * (a1 * x1) + F.shiftrightunsigned(middle, 30) + F.shiftleft(middle.bitwiseAND(F.lit((1 << 30) - 1)), 31) + low


def _mulmodprime(spec: HashSpec, x: Column) -> Column:
    a, b = coefficients(spec, 2, PRIME)
    product = _mulmod(a, _reduced(x))
    return (product % F.lit(_M) + F.lit(b)) % F.lit(_M)


def _poly(spec: HashSpec, x: Column) -> Column:
    """Horner's rule over the array of coefficients, so that a degree of 100 is one small expression."""
    degree = spec.option("degree", 100)
    held = coefficients(spec, degree + 1, PRIME)
    point = _reduced(x)
    rest = F.split(F.lit(",".join(map(str, reversed(held[:-1])))), ",").cast("array<bigint>")

    def step(value: Column, coefficient: Column) -> Column:
        product = _mulmod_columns(value, point)
        return (product % F.lit(_M) + coefficient) % F.lit(_M)

    return F.aggregate(rest, F.lit(held[-1]).cast("bigint"), step)


def _mulshift32(spec: HashSpec, x: Column) -> Column:
    """Bits 32 to 63 of a * x + b modulo 2^64, for keys below 2^32."""
    a, b = coefficients(spec, 2, 1 << 64)
    key = F.when((x >= 0) & (x < F.lit(1 << 32)), x).otherwise(F.raise_error(F.lit("multiply-shift w32 takes keys below 2^32")).cast("bigint"))
    high, low = F.shiftrightunsigned(key, 16), key.bitwiseAND(F.lit(0xFFFF))
    a_high, a_low = a >> 32, a & 0xFFFFFFFF
    carry = F.shiftrightunsigned(F.shiftrightunsigned(F.lit(a_low) * low + F.lit(b & 0xFFFFFFFF), 16) + F.lit(a_low) * high, 16)
    upper = F.lit(a_high) * low + F.shiftleft((F.lit(a_high) * high).bitwiseAND(F.lit(0xFFFF)), 16)
    return (upper + carry + F.lit(b >> 32)).bitwiseAND(F.lit(0xFFFFFFFF))


def _mulshift64(spec: HashSpec, x: Column) -> Column:
    """The top 61 bits of a * x + b modulo 2^128, by 16-bit limbs with a carry from column to column."""
    a, b = coefficients(spec, 2, 1 << 128)
    limb = lambda v, i: v >> 16 * i & 0xFFFF
    xs = [F.shiftrightunsigned(x, 16 * i).bitwiseAND(F.lit(0xFFFF)) for i in range(4)]
    carry: Column = F.lit(0).cast("bigint")
    out: list[Column] = []
    for i in range(8):
        total = carry + F.lit(limb(b, i))
        for j in range(max(0, i - 7), min(4, i + 1)):
            total = total + F.lit(limb(a, i - j)) * xs[j]
        out.append(total.bitwiseAND(F.lit(0xFFFF)))
        carry = F.shiftrightunsigned(total, 16)
    top = F.shiftleft(out[7].bitwiseAND(F.lit(0x7FFF)), 48).bitwiseOR(F.shiftleft(out[6], 32)).bitwiseOR(F.shiftleft(out[5], 16)).bitwiseOR(out[4])
    return F.shiftrightunsigned(top, 3).bitwiseOR(F.shiftleft(F.shiftrightunsigned(out[7], 15), 60))


# --- built-ins --------------------------------------------------------------------------


def _fastmix(spec: HashSpec, x: Column) -> Column:
    if spec.option("bits", 64) == 32:
        return F.shiftleft(F.hash(F.lit(spec.seed).cast("bigint"), x).cast("bigint").bitwiseAND(F.lit(0xFFFFFFFF)), 29)
    return F.shiftrightunsigned(F.xxhash64(F.lit(spec.seed).cast("bigint"), x), 3)


def _digest(spec: HashSpec, x: Column) -> Column:
    text = F.concat(F.lit(f"{spec.seed}|"), x.cast("string"))
    hexed = F.md5(text) if spec.option("algo", "md5") == "md5" else F.sha2(text, 256)
    return F.conv(F.substring(hexed, 1, 15), 16, 10).cast("bigint")


def hash_column(spec: HashSpec, x: Column) -> Column:
    """The hash of a key column: a bigint in [0, spec.range). Null keys hash to null."""
    if spec.family in ("simpletab", "permtab", "mixedtab"):
        return _tabulated(spec, x.cast("bigint"))
    if spec.family == "mulshift":
        return (_mulshift32 if spec.option("variant", "w32") == "w32" else _mulshift64)(spec, x.cast("bigint"))
    made: dict[str, Callable[[HashSpec, Column], Column]] = {"mulmodprime": _mulmodprime, "poly": _poly, "fastmix": _fastmix, "digest": _digest}
    if spec.family not in made:
        raise ValueError(f"{spec.family} has no column form; see ideal_assign")
    hashed = made[spec.family](spec, x.cast("bigint"))
    return F.when(x.isNotNull(), hashed) if spec.family == "fastmix" else hashed


def fraction(spec: HashSpec, h: Column) -> Column:
    """The hash as a fraction in (0, 1]."""
    return (h.cast("double") + 1.0) / float(spec.range)


def ideal_assign(keys: DataFrame, key: str, seed: int, path: str) -> DataFrame:
    """(key, h) with a fresh random value for each distinct key, written once and read back.

    A random column must be materialised before it is joined to several inputs, or each
    would see other values; the space is that of the key set.
    """
    made = keys.select(key).where(F.col(key).isNotNull()).distinct().withColumn("h", F.floor(F.rand(seed) * F.lit(float(1 << 53))).cast("bigint") * F.lit(256))
    made.write.mode("errorifexists").parquet(path)
    return keys.sparkSession.read.parquet(path)


# --- numpy ------------------------------------------------------------------------------


#: The multipliers of XXH64.
XXH = tuple(np.uint64(p) for p in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63))
TURNED = lambda v, n: v << np.uint64(n) | v >> np.uint64(64 - n)


def _xxh64(x: np.ndarray, seed: int) -> np.ndarray:
    """XXH64 of each 8-byte word."""
    p1, p2, p3, p4 = XXH
    h = np.uint64((seed + 0x27D4EB2F165667C5 + 8) & (1 << 64) - 1) ^ TURNED(x * p2, 31) * p1
    h = TURNED(h, 27) * p1 + p4
    h = (h ^ h >> np.uint64(33)) * p2
    h = (h ^ h >> np.uint64(29)) * p3
    return h ^ h >> np.uint64(32)


def many_parts(specs: list[HashSpec]) -> list[dict[str, object] | None]:
    """``tabulation_parts`` of several functions of one family with the same options, filled together; nothing for other families."""
    one = specs[0]
    if one.family not in ("simpletab", "permtab", "mixedtab") or one.option("c", 8) != 8:
        return [tabulation_parts(s) if s.family in ("simpletab", "permtab", "mixedtab") else None for s in specs]
    if any(s.family != one.family or s.options != one.options for s in specs):
        raise ValueError("functions of one family with the same options can be filled together")
    seeds, d = [s.seed for s in specs], one.option("d", 4) if one.family == "mixedtab" else 0
    words = polynomial_values_many(one.family, seeds, (16 + d if d else 9) << 8).reshape(len(specs), -1, 256)
    if d:
        return [{"c": 8, "bits": 8, "d": d, "first": w[:8], "derived": w[8:16] & np.uint64((1 << 8 * d) - 1), "last": w[16:]} for w in words]
    out = [{"c": 8, "bits": 8, "first": w[:8]} for w in words]
    if one.family == "permtab":
        where = one.option("permuted", "high")
        if where == "mix":
            return [o | {"shift": 0, "finish": w[8]} for o, w in zip(out, words, strict=True)]
        shift = 53 if where == "high" else 0
        order = np.argsort(polynomial_values_many("permtab-permutation", seeds, 256), axis=1, kind="stable")
        return [o | {"shift": shift, "finish": (np.arange(256) ^ by).astype(np.uint64) << np.uint64(shift)} for o, by in zip(out, order, strict=True)]
    return out


def hash_numpy(spec: HashSpec, keys: np.ndarray, parts: dict[str, object] | None = None) -> np.ndarray:
    """The same values in numpy (not for the two built-in families that have no twin there); parts are the tables, if they are there already."""
    x = keys.astype(np.int64).view(np.uint64)
    if spec.family in ("simpletab", "permtab", "mixedtab"):
        parts = parts or tabulation_parts(spec)
        bits, low = np.uint64(parts["bits"]), np.uint64((1 << parts["bits"]) - 1)
        word, derived = np.zeros(len(x), np.uint64), np.zeros(len(x), np.uint64)
        for i in range(parts["c"]):
            ch = (x >> np.uint64(i) * bits) & low
            if len(ch) and (ch == ch[0]).all():
                ch = ch[:1]  # a character that all keys share gives all the same word
            word ^= parts["first"][i][ch]
            if spec.family == "mixedtab":
                derived ^= parts["derived"][i][ch]
        if spec.family == "mixedtab":
            for j, table in enumerate(parts["last"]):
                word ^= table[(derived >> np.uint64(j) * bits) & low]
        elif spec.family == "permtab":
            word ^= parts["finish"][(word >> np.uint64(parts["shift"])) & low]
        return word.astype(np.int64)
    if spec.family in ("mulmodprime", "poly"):
        m = np.uint64(PRIME)
        point = (x & m) + (x >> np.uint64(61))
        point = np.where(point >= m, point - m, point)
        held = coefficients(spec, 2, PRIME)[::-1] if spec.family == "mulmodprime" else coefficients(spec, spec.option("degree", 100) + 1, PRIME)
        out = np.full(len(x), held[-1], np.uint64)
        for coefficient in reversed(held[:-1]):
            out = addmod(mulmod(out, point), np.uint64(coefficient))
        return out.astype(np.int64)
    if spec.family == "mulshift" and spec.option("variant", "w32") == "w32":
        a, b = coefficients(spec, 2, 1 << 64)
        return ((x * np.uint64(a) + np.uint64(b)) >> np.uint64(32)).astype(np.int64)
    if spec.family == "mulshift":
        a, b = coefficients(spec, 2, 1 << 128)
        half, low32 = np.uint64(32), np.uint64(0xFFFFFFFF)
        a_low, (x1, x0) = a & (1 << 64) - 1, (x >> half, x & low32)
        a1, a0 = np.uint64(a_low >> 32), np.uint64(a_low & 0xFFFFFFFF)
        middle = a1 * x0 + (a0 * x0 >> half)
        cross = a0 * x1 + (middle & low32)
        upper = a1 * x1 + (middle >> half) + (cross >> half)  # high word of a_low * x
        lower = x * np.uint64(a_low)
        total = lower + np.uint64(b & (1 << 64) - 1)
        upper = upper + x * np.uint64(a >> 64) + np.uint64(b >> 64) + (total < lower).astype(np.uint64)
        return (upper >> np.uint64(3)).astype(np.int64)
    if spec.family == "digest":
        algo = "md5" if spec.option("algo", "md5") == "md5" else "sha256"
        return np.array([int(hashlib.new(algo, f"{spec.seed}|{v}".encode()).hexdigest()[:15], 16) for v in keys.tolist()], np.int64)
    if spec.family == "fastmix" and spec.option("bits", 64) == 64:
        import xxhash

        first = xxhash.xxh64_intdigest(struct.pack("<q", spec.seed), 42)
        return (_xxh64(x, first) >> np.uint64(3)).astype(np.int64)
    if spec.family == "ideal":
        return np.random.default_rng(draw("ideal", spec.seed, "stream", 0, 1 << 63)).integers(0, 1 << 61, len(keys))
    raise ValueError(f"{spec.family} has no numpy form")


def hash_numpy_many(specs: list[HashSpec], keys: np.ndarray) -> np.ndarray:
    """``hash_numpy`` of several functions of one family with the same options, a row for each."""
    one = specs[0]
    if any(s.family != one.family or s.options != one.options for s in specs):
        raise ValueError("functions of one family with the same options can be evaluated together")
    x = keys.astype(np.int64).view(np.uint64)
    if one.family in ("simpletab", "permtab", "mixedtab") and one.option("c", 8) == 8 and len(keys):
        seeds, bits = [s.seed for s in specs], 8
        finish = one.option("permuted", "high") if one.family == "permtab" else None
        d = one.option("d", 4) if one.family == "mixedtab" else 0
        words = polynomial_values_many(one.family, seeds, (16 + d if d else 9) << bits).reshape(len(specs), -1, 1 << bits)
        rows = np.arange(len(specs))[:, None]

        def look_up(tables: np.ndarray) -> np.ndarray:
            out = np.zeros((len(specs), len(x)), np.uint64)
            for i in range(8):
                ch = (x >> np.uint64(8 * i) & np.uint64(255)).astype(np.int64)
                # a character that all keys share gives all the same word
                out ^= tables[:, i, ch[:1]] if (ch == ch[0]).all() else np.take(tables[:, i], ch, axis=1)
            return out

        word = look_up(words[:, :8])
        if d:
            derived = look_up(words[:, 8:16] & np.uint64((1 << d * bits) - 1))
            for j in range(d):
                word ^= words[:, 16 + j][rows, (derived >> np.uint64(8 * j) & np.uint64(255)).astype(np.int64)]
        elif finish == "mix":
            word ^= words[:, 8][rows, (word & np.uint64(255)).astype(np.int64)]
        elif finish:
            shift = np.uint64(53 if finish == "high" else 0)
            order = np.argsort(polynomial_values_many("permtab-permutation", seeds, 256), axis=1, kind="stable")
            tables = (np.arange(256) ^ order).astype(np.uint64) << shift
            word ^= tables[rows, (word >> shift & np.uint64(255)).astype(np.int64)]
        return word.astype(np.int64)
    if one.family == "mulmodprime":
        held = np.array([coefficients(s, 2, PRIME) for s in specs], np.uint64)
        point = addmod((x & np.uint64(PRIME)) % np.uint64(PRIME), x >> np.uint64(61))
        return addmod(mulmod(held[:, :1], point[None, :]), held[:, 1:]).astype(np.int64)
    if one.family == "mulshift" and one.option("variant", "w32") == "w32":
        held = np.array([coefficients(s, 2, 1 << 64) for s in specs], np.uint64)
        return ((x[None, :] * held[:, :1] + held[:, 1:]) >> np.uint64(32)).astype(np.int64)
    return np.stack([hash_numpy(s, keys) for s in specs])


__all__ = ["HashSpec", "fraction", "hash_column", "hash_numpy", "hash_numpy_many", "ideal_assign", "polynomial_values", "tabulation_parts"]
