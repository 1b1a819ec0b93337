"""Document fingerprints by prefix polynomial hashes.

A modular prefix array over code points gives the hash of any span in constant time:
equality of spans is one comparison, and the longest common extension of two positions is
a binary search over span lengths. Two polynomials modulo 2^31 - 1 give 62 bits.

A fingerprint holds the length, the hash of the whole text, and a sketch: of the hashes of
all spans of ``SPAN`` code points, the least in each of ``BINS`` bins. Equal texts have
equal fingerprints; the likeness of two is the Dice coefficient of their span sets, as
estimated from the sketches (0 to 1).

Edge cases: null counts as empty; an empty text has no spans and is like an empty one only;
a text shorter than ``SPAN`` is one span. In the neighbour query rows tie by text; null ids
come last; one row alone is its own neighbour; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from tallysieve.llm import textvec as tv
from tallysieve.llm.arrow_rows import map_rows, release_memory, slices, texts_of

PRIME = (1 << 31) - 1
BASES = (1_073_807_359, 736_338_717)
SPAN, BINS = 16, 32
#: Code points handled at once, so that the arrays stay in a core's cache.
PIECE = 1 << 17
_M, _S = np.uint64(PRIME), np.uint64(31)


def _mod(x: np.ndarray) -> np.ndarray:
    """x modulo the Mersenne prime, for x below 2^63; x itself is overwritten."""
    for _ in range(2):
        high = x >> _S
        x &= _M
        x += high
    x -= _M * (x >= _M)
    return x


_powers: dict[int, np.ndarray] = {}


def _power(base: int, n: int) -> np.ndarray:
    held = _powers.get(base)
    if held is None or len(held) < n:
        size = max(n, tv.CHUNK + (tv.CHUNK >> 2))
        held = np.ones(1, np.uint64)
        while len(held) < size:
            held = np.concatenate([held, _mod(held * np.uint64(pow(base, len(held), PRIME)))])
        _powers[base] = held
    return held


class PrefixHashes:
    """Prefix arrays over the texts of one chunk, and what they answer."""

    def __init__(self, texts: list[str]):
        self.joined, cp, self.offsets = tv.codepoints(texts)
        self.size = n = len(cp)
        value = cp.astype(np.uint64) + np.uint64(1)
        self.prefix = []
        for base in BASES:
            array = np.zeros(n + 1, np.uint64)
            np.cumsum(_mod(value * _power(base, n)[:n]), out=array[1:])
            self.prefix.append(_mod(array))

    def half(self, which: int, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """31-bit hashes of spans by one of the two polynomials."""
        prefix, down = self.prefix[which], _power(pow(BASES[which], -1, PRIME), self.size + 1)
        value = prefix[ends]
        value += _M
        value -= prefix[starts]
        value = _mod(value)
        value *= down[starts]
        return _mod(value)

    def spans(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """62-bit hashes of spans, given by positions in the chunk."""
        return self.half(0, starts, ends) << _S | self.half(1, starts, ends)

    def windows(self, width: int) -> tuple[np.ndarray, np.ndarray]:
        """31-bit hashes of all spans of this width inside a text (or of the whole shorter text), and their text's index."""
        length = np.diff(self.offsets)
        count = np.where(length >= width, length - width + 1, length > 0)
        owner = np.repeat(np.arange(len(length)), count)
        begin = np.arange(len(owner)) - np.repeat(np.cumsum(count) - count, count) + self.offsets[owner]
        return self.half(0, begin, np.minimum(begin + width, self.offsets[owner + 1])), owner

    def whole(self) -> np.ndarray:
        return self.spans(self.offsets[:-1], self.offsets[1:])


def spans_equal(a: PrefixHashes, at_a: np.ndarray, b: PrefixHashes, at_b: np.ndarray, length: np.ndarray) -> np.ndarray:
    return a.spans(at_a, at_a + length) == b.spans(at_b, at_b + length)


def common_extension(a: PrefixHashes, at_a: np.ndarray, b: PrefixHashes, at_b: np.ndarray, limit: np.ndarray) -> np.ndarray:
    """Length of the longest equal spans that begin at the given positions, at most ``limit``."""
    low, high = np.zeros(len(at_a), np.int64), limit.astype(np.int64).copy()
    while (low < high).any():
        middle = (low + high + 1) // 2
        same = spans_equal(a, at_a, b, at_b, middle)
        low, high = np.where(same, middle, low), np.where(same, high, middle - 1)
    return low


def sketches(hashes: PrefixHashes, width: int = SPAN, bins: int = BINS) -> np.ndarray:
    """For each text the least mixed span hash of each bin; the largest value marks an empty bin."""
    spans, owner = hashes.windows(width)
    mixed = spans
    mixed *= np.uint64(0xBF58476D1CE4E5B9)
    mixed ^= mixed >> np.uint64(31)
    mixed *= np.uint64(0x94D049BB133111EB)
    n = len(hashes.offsets) - 1
    least = np.full(n * bins, np.uint64(2**64 - 1))
    shift = np.uint64(64 - bins.bit_length() + 1)
    np.minimum.at(least, owner * bins + (mixed >> shift).astype(np.int64), mixed)
    return least.reshape(n, bins)


def fingerprints(hashes: PrefixHashes) -> tuple[list[str], np.ndarray]:
    """The fingerprint of each text, and the 16-bit values (65535: empty) that likeness compares."""
    least = sketches(hashes)
    short = np.where(least == np.uint64(2**64 - 1), 65535, (least & np.uint64(0xFFFF)) % np.uint64(65535)).astype(">u2")
    length, whole = np.diff(hashes.offsets), hashes.whole()
    return [f"{n:x}.{w:016x}.{row.tobytes().hex()}" for n, w, row in zip(length.tolist(), whole.tolist(), short, strict=True)], short


def _dice(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    used = (a != 65535) | (b != 65535)
    same = ((a == b) & used).sum(axis=1)
    union = used.sum(axis=1)
    jaccard = np.where(union > 0, same / np.maximum(union, 1), 1.0)
    return 2 * jaccard / (1 + jaccard)


def likeness(a: str, b: str) -> float:
    """Of two fingerprints: 1 for equal ones, else the estimated Dice coefficient of the span sets."""
    if a == b:
        return 1.0
    rows = [np.frombuffer(bytes.fromhex(x.rpartition(".")[2]), ">u2")[None, :] for x in (a, b)]
    return float(_dice(*rows)[0])


def fingerprint_frame(df: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(key, n_chars, fingerprint) of every row."""

    def make():
        def work(keys, texts):
            texts, out, size = texts_of(texts), [], []
            for a, b in tv.chunked(texts, PIECE):
                hashes = PrefixHashes(texts[a:b])
                out += fingerprints(hashes)[0]
                size += np.diff(hashes.offsets).tolist()
            return {"k": pa.array(keys), "n_chars": pa.array(size, pa.int64()), "fingerprint": pa.array(out, pa.string())}

        return work

    schema = f"k {df.schema[key].dataType.simpleString()}, n_chars bigint, fingerprint string"
    return map_rows(df, [key, text], make, schema).withColumnRenamed("k", key)


def half_replaced(text: str, other: str) -> str:
    """The text with its last half replaced by as much as there is of the other's beginning."""
    half = len(text) // 2
    return text[: len(text) - half] + other[:half]


def compared(texts: list[str], follows: list[bool]) -> dict[str, list]:
    """For each text that the next one in the list follows: its fingerprint, that of its
    half-replaced form, and how these and the next one's compare."""
    out: dict[str, list] = {k: [] for k in ("n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next", "common_start")}
    for a, b in tv.chunked(texts[:-1], PIECE):
        use = np.flatnonzero(follows[a:b])
        own = PrefixHashes(texts[a : b + 1])
        edited = [half_replaced(texts[a + i], texts[a + i + 1]) for i in use.tolist()]
        new = PrefixHashes(edited)
        own_print, own_bins = fingerprints(own)
        new_print, new_bins = fingerprints(new)
        size, new_size = np.diff(own.offsets)[use], np.diff(new.offsets)
        out["n_chars"] += size.tolist()
        out["edited_sha256"] += [hashlib.sha256(t.encode()).hexdigest() for t in edited]
        mine = [own_print[i] for i in use.tolist()]
        out["fingerprint"] += mine
        out["edited_fingerprint"] += new_print
        for name, prints, bins in (("near_edited", new_print, new_bins), ("near_next", [own_print[i + 1] for i in use.tolist()], own_bins[use + 1])):
            equal = np.array([x == y for x, y in zip(mine, prints, strict=True)], bool)
            out[name] += np.where(equal, 1.0, _dice(own_bins[use], bins)).tolist()
        out["common_start"] += common_extension(own, own.offsets[use], new, new.offsets[:-1], np.minimum(size, new_size)).tolist()
    return out


def neighbour_frame(df: DataFrame, make_rows: Callable[[list[str], list[bool]], dict[str, list]], schema: str, text: str = "text", key: str = "doc_id") -> DataFrame:
    """Apply a function to the texts in descending order of the key, with marks of those that the next row follows.

    The rows are dealt out by ranges of the key, each to the partition of its number; each range also
    gets the first row of the range that follows (after the last: of the first), so that one
    exchange of the texts suffices and no order over all rows is made in one task. The bounds of the
    ranges are quantiles of a sample of the keys; they decide how even the ranges are, never the result.
    """
    spark = df.sparkSession
    kind = df.schema[key].dataType.simpleString()
    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    rows = df.select(df[key].alias("k"), F.coalesce(df[text], F.lit("")).alias("t"))
    bounds = _bounds(rows.select("k"), parts)
    number = _range_of(F.col("k"), bounds, kind)
    dealt = rows.withColumn("part", number)
    first = dealt.groupBy("part").agg(F.max("k").alias("top"))
    # one row of two values for each range, so few that every task can hold them; the texts are not moved for it
    heads = (
        dealt.join(F.broadcast(first.withColumnRenamed("part", "of")), (F.col("part") == F.col("of")) & F.col("k").eqNullSafe(F.col("top")))
        .groupBy("part")
        .agg(F.max("t").alias("t"))
    )
    # one row for each range: their order is made in one task
    order = first.select("part", F.lead("part").over(Window.orderBy(F.desc("part"))).alias("next"), F.max("part").over(Window.partitionBy(F.lit(0))).alias("last"))
    halo = order.select(F.col("part").alias("to"), F.coalesce("next", "last").alias("part")).join(heads, "part").select(F.lit(None).cast(kind).alias("k"), "t", F.col("to").alias("part"), F.lit(1).alias("halo"))
    both = dealt.withColumn("halo", F.lit(0)).unionByName(halo)
    sorted_rows = both.repartitionById(len(bounds) + 2, F.col("part")).sortWithinPartitions(F.desc("part"), "halo", F.desc_nulls_last("k"), F.desc("t"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        for batch in batches:
            own_type = batch.schema.field(0).type
            for part in slices(batch):
                held += zip(*(c.to_pylist() for c in part.columns), strict=True)
                follows = [not halo and p == q for (_, _, p, halo), (_, _, q, _) in zip(held, held[1:], strict=False)]
                if any(follows):
                    ids = [row[0] for row, ok in zip(held, follows, strict=False) if ok]
                    yield pa.RecordBatch.from_pydict({"k": pa.array(ids, own_type), **make_rows([row[1] for row in held], follows)})
                held = held[-1:]
        release_memory()

    return sorted_rows.mapInArrow(run, f"k {kind}, {schema}").withColumnRenamed("k", key)


def _bounds(keys: DataFrame, parts: int) -> list:
    """Ascending keys between the ranges, parts - 1 at most."""
    if parts < 2:
        return []
    n = keys.count()
    share = min(1.0, min(50 * parts, 1_000_000) / max(n, 1))
    seen = sorted(r.k for r in (keys.sample(share, 1) if share < 1 else keys).where("k IS NOT NULL").collect())
    return sorted({seen[len(seen) * i // parts] for i in range(1, parts)}) if seen else []


def _range_of(key: Column, bounds: list, kind: str) -> Column:
    """Number of the range of a key: 0 for null, else one more than the bounds at or below it, by binary search in one array."""
    if not bounds:
        return F.when(key.isNull(), 0).otherwise(1)
    held = F.array(*[F.lit(b).cast(kind) for b in bounds])
    steps = F.array(*[F.lit(1 << i) for i in range(len(bounds).bit_length() - 1, -1, -1)])
    below = F.aggregate(steps, F.lit(0), lambda at, step: F.when(F.get(held, at + step - 1) <= key, at + step).otherwise(at))
    return F.when(key.isNull(), F.lit(0)).otherwise(below + 1)


FINGERPRINT_COLUMNS = "n_chars bigint, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, common_start bigint"
