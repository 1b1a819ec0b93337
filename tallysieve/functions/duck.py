"""The families as DuckDB expressions, for the SQL that checks the queries."""

from __future__ import annotations

from tallysieve.functions.families import tabulation_parts
from tallysieve.functions.seeds import PRIME, HashSpec, coefficients


def _pick(table, index: str) -> str:
    return f"([{','.join(map(str, table.tolist()))}]::BIGINT[])[({index}) + 1]"


def hash_sql(spec: HashSpec, x: str) -> str:
    """The hash of a non-negative BIGINT expression."""
    x = f"({x})"
    if spec.family in ("simpletab", "permtab", "mixedtab"):
        parts = tabulation_parts(spec)
        bits, low = parts["bits"], (1 << parts["bits"]) - 1

        def xor_all(tables, of: str) -> str:
            out = ""
            for i, t in enumerate(tables):
                one = _pick(t, f"({of} >> {bits * i}) & {low}")
                out = f"xor({out}, {one})" if out else one
            return out

        word = xor_all(parts["first"], x)
        if spec.family == "mixedtab":
            return f"(SELECT xor(w.w, {xor_all(parts['last'], 'w.d')}) FROM (SELECT {word} AS w, {xor_all(parts['derived'], x)} AS d) AS w)"
        if spec.family == "permtab":
            finish = _pick(parts["finish"], f"(w.w >> {parts['shift']}) & {low}")
            return f"(SELECT xor(w.w, {finish}) FROM (SELECT {word} AS w) AS w)"
        return word
    if spec.family == "mulmodprime":
        a, b = coefficients(spec, 2, PRIME)
        return f"(({a}::HUGEINT * {x} + {b}) % {PRIME})::BIGINT"
    if spec.family == "poly":
        held = coefficients(spec, spec.option("degree", 100) + 1, PRIME)
        out = f"{held[-1]}::HUGEINT"
        for coefficient in reversed(held[:-1]):
            out = f"(({out} * {x} + {coefficient}) % {PRIME})"
        return f"{out}::BIGINT"
    if spec.family == "mulshift" and spec.option("variant", "w32") == "w32":
        a, b = coefficients(spec, 2, 1 << 64)
        return f"((({a}::HUGEINT * {x} + {b}) % 18446744073709551616::HUGEINT) // 4294967296)::BIGINT"
    if spec.family == "mulshift":
        # the 128-bit product by halves of a and b, for keys below 2^62
        a, b = coefficients(spec, 2, 1 << 128)
        low = f"(({a & (1 << 64) - 1}::HUGEINT * {x} + {b & (1 << 64) - 1}::HUGEINT) // {1 << 64}::HUGEINT)"
        high = f"(({a >> 64}::HUGEINT * {x}) % {1 << 64}::HUGEINT)"
        return f"((({low} + {high} + {b >> 64}::HUGEINT) % {1 << 64}::HUGEINT) // 8)::BIGINT"
    if spec.family == "digest" and spec.option("algo", "md5") == "md5":
        return f"('0x' || substr(md5('{spec.seed}|' || {x}), 1, 15))::BIGINT"
    if spec.family == "digest":
        return f"('0x' || substr(sha256('{spec.seed}|' || {x}), 1, 15))::BIGINT"
    raise ValueError(f"{spec.family} has no DuckDB form")


def text_key_sql(x: str) -> str:
    return f"('0x' || substr(md5({x}), 1, 15))::BIGINT"
