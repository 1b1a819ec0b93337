"""The reliability laboratory: many seeds, one estimate each, and statistics of their errors.

Trials are independent in the seed. A key set of at most ``MOST_KEYS`` travels to the tasks
once, seeds are rows of a frame, and each task evaluates its seeds in numpy, many functions at a time. A larger set stays
in blocks, and tasks evaluate the functions on them: counts are added up; for bottom-k, the values in a window round the place of the
k-th least value are gathered, and where it lies elsewhere, counts by bins of the hash tell its bin, whose values are gathered in a second pass. Where
keys lie in runs of consecutive ones, seeds are dealt to the tasks instead, and each makes the keys from the runs; how many
of them a linear function puts below a threshold is a sum of floors, which takes some 60 steps for a run of any length.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tallysieve.functions.counting import Block, counts_below, line_of, windows
from tallysieve.functions.families import hash_column, hash_numpy, hash_numpy_many, many_parts
from tallysieve.functions.seeds import PRIME, HashSpec, repeat

MOST_KEYS = 2_000_000
BLOCK, BINS = 1 << 20, 1024
#: Hash values that a task makes at once.
CELLS = 1 << 18
#: Keys of a piece that is hashed at once; more keys are counted by ``counts_below``.
PIECE = 1 << 14
#: Seeds that a task evaluates on its block before it passes results on, and the tasks for each block.
SEEDS, SHARES = 32, 4
#: Seeds that a task evaluates at once on keys that it makes from runs.
DEALT = 64
#: Half the width of a window round the k-th least value, in deviations of a fully random function.
REACH = 5.5
TABULATION = ("permtab", "mixedtab", "simpletab")


@dataclass(frozen=True)
class Setting:
    """A family with its options and the number of repetitions whose median counts."""

    family: str
    r: int = 1
    options: tuple[tuple[str, object], ...] = ()

    @property
    def label(self) -> str:
        extra = "".join(f"-{v}" for _, v in self.options)
        return f"{self.family}{extra}" + (f" x{self.r}" if self.r > 1 else "")


#: The families that the experiments compare, once alone and once with five repetitions where tails are weak.
SINGLE = (Setting("permtab"), Setting("mixedtab"), Setting("mulshift"), Setting("mulmodprime"), Setting("fastmix"))
REPEATED = (Setting("permtab"), Setting("mixedtab"), Setting("mulshift", 5), Setting("mulmodprime", 5), Setting("fastmix", 5))


#: A sum of floors takes about as long as so many hashes.
RUN_COST = 8192


def runs_of(keys: np.ndarray) -> list[tuple[int, int]]:
    """(first key, length) of the runs of consecutive keys in sorted distinct ones; none if sums of floors
    would be slower than hashes, or keys are beyond the range in which the functions are linear."""
    if not len(keys) or keys[0] < 0 or keys[-1] >= PRIME:
        return []
    begin = np.flatnonzero(np.diff(keys, prepend=keys[0] - 2) != 1)
    if len(begin) * RUN_COST > len(keys):
        return []
    return list(zip(keys[begin].tolist(), np.diff(np.append(begin, len(keys))).tolist(), strict=True))


def floor_sum(n: int, m: int, a: int, b: int) -> int:
    """The sum of (a i + b) // m over i < n, as Euclid's algorithm has it."""
    total = 0
    while n:
        q, a = divmod(a, m)
        total += q * (n * (n - 1) // 2)
        q, b = divmod(b, m)
        total += q * n
        n, b = divmod(a * n + b, m)
        m, a = a, m
    return total


def count_in_runs(spec: HashSpec, runs: list[tuple[int, int]], threshold: int) -> int:
    """How many keys of the runs a linear function puts below the threshold: a value that reaches it adds
    one to the quotient when the rest up to the modulus is added."""
    return _counter(spec, runs)(threshold)


def _counter(spec: HashSpec, runs: list[tuple[int, int]]):
    """``count_in_runs`` of one function as a function of the threshold."""
    m, a, b, shift = line_of(spec)
    held = [(n, c, floor_sum(n, m, a, c)) for n, c in ((n, (a * first + b) % m) for first, n in runs)]

    def below(threshold: int) -> int:
        rest = m - min(m, int(threshold) << shift)
        return sum(n - floor_sum(n, m, a, c + rest) + whole for n, c, whole in held)

    return below


def least_in_runs(spec: HashSpec, runs: list[tuple[int, int]], k: int) -> int:
    """The k-th least value that a linear function gives to keys of the runs, which hold k at least."""
    below = _counter(spec, runs)
    low, high, before, upto = 0, spec.range, 0, sum(n for _, n in runs)
    straight = True
    while high - low > 1:  # below(low) < k <= below(high)
        at = low + ((high - low) * (2 * (k - before) - 1) // (2 * (upto - before)) if straight else (high - low) // 2)
        at = min(max(at, low + 1), high - 1)
        c = below(at)
        if c < k:
            low, before = at, c
        else:
            high, upto = at, c
        straight = not straight and upto - before > 2
    return low


#: Fractions of the modulus are counted in so many parts when many linear functions are looked at together.
PARTS = 1 << 62
#: Sums of floors that are made at once.
SUMS = 1 << 14


def _floor_sums(n: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """``floor_sum`` for the modulus PARTS of many n below 2^31, a below PARTS and b below 2 PARTS, modulo 2^64."""
    n, a, b = (np.array(x, np.int64) for x in np.broadcast_arrays(n, a, b))
    m, total = np.full(n.shape, PARTS, np.int64), np.zeros(n.shape, np.int64)
    over = lambda x, y: (x.view(np.uint64) // y.view(np.uint64)).view(np.int64)
    while n.any():
        q = over(a, m)
        a -= q * m
        total += q * (n * (n - 1) >> 1)
        q = over(b, m)
        b -= q * m
        total += q * n
        q = ((a.astype(float) * n + b) / m).astype(np.int64)  # one too many or too few at most
        b += a * n - q * m
        less, more = b < 0, b >= m
        q += more.astype(np.int64) - less
        b += m * less - m * more
        n, m, a = q, np.maximum(a, 1), m
    return total


def leasts_in_runs(specs: list[HashSpec], runs: list[tuple[int, int]], k: int) -> list[int]:
    """``least_in_runs`` of many linear functions.

    They are looked at together, with slopes and starts cut down to fractions of PARTS. These lag behind the true
    values by ``lag`` at most. What they say is proven where no other value is as near as that to the one found, and none
    as near to the modulus; a function for which this does not hold is left to exact sums.
    """
    length = np.array([n for _, n in runs], np.int64)
    lag, n = int(length.max()) + 1, int(length.sum())
    if lag >= 1 << 31:
        return [least_in_runs(s, runs, k) for s in specs]
    out: list[int] = []
    step = max(1, SUMS // len(runs))
    for begin in range(0, len(specs), step):
        own = specs[begin : begin + step]
        lines = [line_of(s) for s in own]
        slope = np.array([a * PARTS // m for m, a, _, _ in lines], np.int64)[:, None]
        start = np.array([[(a * first + b) % m * PARTS // m for first, _ in runs] for m, a, b, _ in lines], np.int64)
        base = _floor_sums(length, slope, start)

        def each(at: np.ndarray, rows: np.ndarray) -> np.ndarray:
            """Keys of each run below a cut, for some of the functions."""
            return length - _floor_sums(length, slope[rows], start[rows] + (PARTS - at[:, None])) + base[rows]  # noqa: B023

        every = np.arange(len(own))
        low, high = np.zeros(len(own), np.int64), np.full(len(own), PARTS)
        before, upto, straight = np.zeros(len(own), np.int64), np.full(len(own), n), np.ones(len(own), bool)
        while len(open_ := np.flatnonzero((upto - before > 1) & (high - low > 4 * lag))):  # before < k <= upto
            gap = (high - low)[open_]
            share = (2 * (k - before[open_]) - 1) / (2 * (upto - before)[open_])
            at = low[open_] + np.clip(np.where(straight[open_], (gap * share).astype(np.int64), gap // 2), 1, gap - 1)
            c = each(at, open_).sum(axis=1)
            few, many = c < k, c >= k
            low[open_[few]], before[open_[few]] = at[few], c[few]
            high[open_[many]], upto[open_[many]] = at[many], c[many]
            straight[open_] = ~straight[open_] & ((upto - before)[open_] > 2)
        run = np.argmax(each(high, every) - each(low, every), axis=1)
        s, a, left, right = start[every, run], slope[:, 0], np.zeros(len(own), np.int64), length[run].copy()
        cuts = np.stack([s + (PARTS - low), s + (PARTS - high)])
        while (right - left > 1).any():  # the value is that of a key of left to right - 1
            middle = (left + right) // 2
            sums = _floor_sums(middle, a, cuts)
            there = sums[0] > sums[1]
            left, right = np.where(there, left, middle), np.where(there, middle, right)
        value = np.array([(int(x) * int(i) + int(y)) % PARTS for x, i, y in zip(a, left, s, strict=True)], np.int64)
        proven = (value >= lag) & (value < PARTS - 2 * lag - 1)
        clear = [each(np.clip(v, 0, PARTS), every).sum(axis=1) for v in (value - lag, value + (lag + 1), np.full(len(own), PARTS - lag))]
        proven &= (clear[0] == k - 1) & (clear[1] == k) & (clear[2] == n)
        for spec, (m, x, y, shift), i, r, sure in zip(own, lines, left.tolist(), run.tolist(), proven.tolist(), strict=True):
            out.append((x * (runs[r][0] + i) + y) % m >> shift if sure else least_in_runs(spec, runs, k))
    return out


def keys_of_runs(runs: list[tuple[int, int]], most: int) -> Iterator[np.ndarray]:
    """The keys of the runs in order, at most so many at a time, cut where blocks of 256 end."""
    held, room = [], most
    for first, n in runs:
        while n:
            m = min(n, room)
            if 256 < m < n:
                m -= (first + m) & 255
            held.append(np.arange(first, first + m))
            first, n, room = first + m, n - m, room - m
            if room <= 256:
                yield np.concatenate(held)
                held, room = [], most
    if held:
        yield np.concatenate(held)


def _pieces(spec: HashSpec, keys: np.ndarray) -> Iterator[np.ndarray]:
    """The hashes of many keys, piece by piece."""
    return (hash_numpy(spec, keys[i : i + PIECE]) for i in range(0, len(keys), PIECE))


def estimates(specs: list[HashSpec], keys: np.ndarray | Block, design: str, size: float) -> np.ndarray:
    """Distinct counts by threshold samples (size: p) or unbiased bottom-k samples (size: k), one for each function."""
    k, out = int(size), []
    block = keys if isinstance(keys, Block) else Block(np.sort(keys))
    keys = block.keys
    if design != "threshold" and len(keys) < k:
        return np.full(len(specs), float(len(keys)))
    if design == "threshold" and specs and line_of(specs[0]) and (runs := block.once("runs", lambda: runs_of(keys))):
        return np.array([count_in_runs(s, runs, s.threshold(size)) for s in specs]) / size
    if design == "threshold" and len(keys) > min(CELLS, PIECE) and specs and specs[0].family != "ideal":
        return np.array(counts_below(specs, block, [s.threshold(size) for s in specs])) / size
    step = max(1, CELLS // max(len(keys), 1))
    for begin in range(0, len(specs), step):  # so many hashes at a time as stay in a core's cache
        own = specs[begin : begin + step]
        h = hash_numpy_many(own, keys)
        if design == "threshold":
            out.append((h < own[0].threshold(size)).sum(axis=1) / size)
        else:
            out.append((k - 1) / ((np.partition(h, k - 1, axis=1)[:, k - 1].astype(float) + 1) / own[0].range))
    return np.concatenate(out) if out else np.zeros(0)


def specs_of(setting: Setting, seed: int, most: int) -> list[HashSpec]:
    """The r functions of a trial; most is the largest key."""
    options = dict(setting.options)
    if setting.family == "mulshift" and not options:
        options["variant"] = "w32" if most < 1 << 32 else "w64"
    return repeat(HashSpec.of(setting.family, seed, **options), setting.r)


def trial_row(setting: Setting, seeds: list[int], keys: np.ndarray | Block, design: str, size: float) -> np.ndarray:
    """Experiments, one for each seed: the median of r estimates, each with 1/r of the space."""
    most = int((keys.keys if isinstance(keys, Block) else keys).max(initial=0))
    specs = [spec for seed in seeds for spec in specs_of(setting, seed, most)]
    return np.median(estimates(specs, keys, design, size / setting.r).reshape(len(seeds), setting.r), axis=1)


def trial(setting: Setting, seed: int, keys: np.ndarray, design: str, size: float) -> float:
    return float(trial_row(setting, [seed], keys, design, size)[0])


def trials(spark: SparkSession, keys: DataFrame, design: str, size: float, count: int, settings: tuple[Setting, ...] = SINGLE, first_seed: int = 1) -> DataFrame:
    """(family, r, seed, n, estimate, rel_err): one row for each setting and seed."""
    distinct = keys.select("key").where("key IS NOT NULL").distinct()
    n, most = distinct.agg(F.count("*"), F.coalesce(F.max("key"), F.lit(0))).first()
    if n > MOST_KEYS:
        return blocked_trials(spark, distinct, n, most, design, size, count, settings, first_seed)
    held = np.sort(distinct.toPandas()["key"].to_numpy(np.int64))
    shared = spark.sparkContext.broadcast(held)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own = Block(shared.value)
        for frame in frames:
            seeds = frame["seed"].tolist()
            for begin in range(0, len(seeds), 64):
                part = seeds[begin : begin + 64]
                for s in settings:
                    out = pd.DataFrame({"family": s.label, "r": s.r, "seed": part, "n": len(own), "estimate": trial_row(s, part, own, design, size)})
                    out["rel_err"] = (out["n"] - out["estimate"]) / out["n"]
                    yield out

    parts = max(1, min(count, 4 * spark.sparkContext.defaultParallelism))
    seeds = spark.range(first_seed, first_seed + count, 1, parts).withColumnRenamed("id", "seed")
    return seeds.mapInPandas(run, "family string, r int, seed bigint, n bigint, estimate double, rel_err double")


def _block_hashes(spec: HashSpec, own: np.ndarray) -> Iterator[np.ndarray]:
    """Hashes of a sorted block, by pieces; stored random values are drawn anew for each block."""
    if spec.family == "ideal":
        yield np.random.default_rng([spec.seed, int(own[0]) & (1 << 63) - 1, int(own[0] < 0)]).integers(0, spec.range, len(own))
    else:
        yield from _pieces(spec, own)


def _block_windows(specs: list[HashSpec], block: Block, cuts: list[tuple[int, int]]) -> list[tuple[int, np.ndarray]]:
    if specs[0].family != "ideal":
        return windows(specs, block, cuts)
    drawn = (np.concatenate(list(_block_hashes(s, block.keys))) for s in specs)
    return [(int(np.count_nonzero(h < low)), h[(h >= low) & (h < high)]) for h, (low, high) in zip(drawn, cuts, strict=True)]


def _runs_of_blocks(blocks: DataFrame) -> list[tuple[int, int]]:
    """The runs of all blocks together; none if one of them has too many."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own = _sorted_keys(frames)
        if len(own):
            yield pd.DataFrame(runs_of(own) or [(0, 0)], columns=["first", "length"])

    out: list[tuple[int, int]] = []
    for first, n in sorted((x.first, x.length) for x in blocks.mapInPandas(run, "first bigint, length bigint").collect()):
        if not n:
            return []
        if out and sum(out[-1]) == first:
            out[-1] = (out[-1][0], out[-1][1] + n)
        else:
            out.append((first, n))
    return out


def _sorted_keys(frames: Iterator[pd.DataFrame]) -> np.ndarray:
    parts = [f["key"].to_numpy(np.int64) for f in frames]
    return np.sort(np.concatenate(parts)) if parts else np.zeros(0, np.int64)


def blocked_trials(spark: SparkSession, distinct: DataFrame, n: int, most: int, design: str, size: float, count: int, settings: tuple[Setting, ...], first_seed: int = 1) -> DataFrame:
    """The same for any number of keys, which stay where they are."""
    by, keyed = ["setting", "seed", "rep"], "setting int, seed bigint, rep int"
    ks = [int(size / s.r) for s in settings]
    if design != "threshold" and min(ks) < 1:
        raise ValueError("bottom-k takes a k of 1 at least for each repetition")
    tasks = spark.sparkContext.defaultParallelism
    blocks = distinct.repartitionByRange(tasks * -(-n // (BLOCK * tasks)), "key").persist(StorageLevel.DISK_ONLY)
    made = [np.full((count, s.r), np.nan) for s in settings]
    last = first_seed + count

    def estimate(i: int, spec: HashSpec, value: int) -> float:
        return (ks[i] - 1) / ((float(value) + 1) / spec.range)

    def take(frame: DataFrame) -> None:
        """One row for each function, whatever the number of keys."""
        got = frame.toPandas()
        for i in range(len(settings)):
            own = got[got["setting"] == i]
            made[i][own["seed"].to_numpy() - first_seed, own["rep"].to_numpy()] = own["e"].to_numpy(float)

    # keys in runs: seeds are dealt to tasks, which make the keys themselves; linear functions need none
    dealt = [i for i, s in enumerate(settings) if s.family != "ideal"]
    runs = _runs_of_blocks(blocks) if dealt else []
    if not runs:
        dealt = []

    def settled(i: int, spec: HashSpec, below: int, values: np.ndarray) -> float:
        """The estimate if the k-th least value lies in the window."""
        at = ks[i] - below - 1
        return float(n) if ks[i] > n else estimate(i, spec, np.partition(values, at)[at]) if 0 <= at < len(values) else np.nan

    def cuts_of(i: int, spec: HashSpec) -> tuple[int, int]:
        if design == "threshold":
            return (spec.threshold(size / settings[i].r),) * 2
        k = ks[i]
        return spec.threshold((k - REACH * k**0.5 - 2) / n), spec.threshold((k + REACH * k**0.5 + 2) / n)

    def of_seeds(seeds: list[int]) -> pd.DataFrame:
        rows, hashed = [], []
        for i in dealt:
            named = [(i, seed, j, spec) for seed in seeds for j, spec in enumerate(specs_of(settings[i], seed, most))]
            specs, p = [x[3] for x in named], size / settings[i].r
            if not line_of(specs[0]):
                held = many_parts(specs) if specs[0].option("c", 8) == 8 else None
                hashed.append((i, named, specs, [cuts_of(i, s) for s in specs], held, [0] * len(specs), [[] for _ in specs]))
                continue
            if design == "threshold":
                es = [count_in_runs(s, runs, s.threshold(p)) / p for s in specs]
            elif ks[i] > n:
                es = [float(n)] * len(specs)
            else:
                es = [estimate(i, s, v) for s, v in zip(specs, leasts_in_runs(specs, runs, ks[i]), strict=True)]
            rows += [(*x[:3], e) for x, e in zip(named, es, strict=True)]
        for keys in keys_of_runs(runs, BLOCK) if hashed else ():
            block = Block(keys)
            for _, _, specs, cuts, held, below, inside in hashed:
                for at, (c, values) in enumerate(windows(specs, block, cuts, held)):
                    below[at] += c
                    inside[at].append(values)
        for i, named, _, _, _, below, inside in hashed:
            for x, c, values in zip(named, below, inside, strict=True):
                rows.append((*x[:3], c / (size / settings[i].r) if design == "threshold" else settled(i, x[3], c, np.concatenate(values))))
        return pd.DataFrame(rows, columns=[*by, "e"])

    def by_runs(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            seeds = frame["seed"].tolist()
            for begin in range(0, len(seeds), DEALT):
                yield of_seeds(seeds[begin : begin + DEALT])

    if dealt:
        take(spark.range(first_seed, last, 1, max(1, min(count, 4 * tasks))).withColumnRenamed("id", "seed").mapInPandas(by_runs, f"{keyed}, e double"))
    others = [i for i in range(len(settings)) if i not in dealt]

    def over(share: int):
        """Rows (setting, seed, rep, below, made) of each block, for one share of the seeds."""

        def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            own = Block(_sorted_keys(frames))
            if not len(own):
                return
            mine = range(first_seed + share, last, SHARES)
            for begin in range(0, len(mine), SEEDS):
                for i in others:
                    named = [(i, seed, j, spec) for seed in mine[begin : begin + SEEDS] for j, spec in enumerate(specs_of(settings[i], seed, most))]
                    specs = [x[3] for x in named]
                    found = _block_windows(specs, own, [cuts_of(i, s) for s in specs])
                    yield pd.DataFrame([(*x[:3], below, values.tobytes()) for x, (below, values) in zip(named, found, strict=True)], columns=[*by, "below", "made"])

        return run

    def settle(frame: pd.DataFrame) -> pd.DataFrame:
        out = []
        for j, own in frame.groupby("rep"):
            i, seed = int(own["setting"].iloc[0]), int(own["seed"].iloc[0])
            values = np.concatenate([np.frombuffer(x, np.int64) for x in own["made"]])
            out.append((i, seed, j, settled(i, specs_of(settings[i], seed, most)[j], int(own["below"].sum()), values)))
        return pd.DataFrame(out, columns=[*by, "e"])

    if others:
        found = blocks.mapInPandas(over(0), f"{keyed}, below bigint, made binary")
        for share in range(1, SHARES):
            found = found.unionAll(blocks.mapInPandas(over(share), f"{keyed}, below bigint, made binary"))
        if design == "threshold":
            p = F.lit(float(size)) / F.get(F.array(*[F.lit(float(s.r)) for s in settings]), F.col("setting"))
            take(found.groupBy(*by).agg(F.sum("below").alias("c")).select(*by, (F.col("c") / p).alias("e")))
        else:
            take(found.groupBy("setting", "seed").applyInPandas(settle, f"{keyed}, e double"))
    missed = [(i, int(seed) + first_seed, int(j)) for i, e in enumerate(made) for seed, j in zip(*np.nonzero(np.isnan(e)), strict=True)]
    if missed:
        take(_by_bins(blocks, n, most, settings, ks, missed, estimate))
    blocks.unpersist()
    rows = [(s.label, s.r, first_seed + t, n, float(e), (n - float(e)) / n) for s, own in zip(settings, made, strict=True) for t, e in enumerate(np.median(own, axis=1))]
    return spark.createDataFrame(rows, "family string, r int, seed bigint, n bigint, estimate double, rel_err double")


def _by_bins(blocks: DataFrame, n: int, most: int, settings: tuple[Setting, ...], ks: list[int], missed: list[tuple[int, int, int]], estimate) -> DataFrame:
    """Bottom-k of single functions wherever their k-th least value is: counts by bins tell its bin, whose values are gathered."""
    spark, by, keyed = blocks.sparkSession, ["setting", "seed", "rep"], "setting int, seed bigint, rep int"
    width = lambda spec: -(-spec.range // BINS)

    def over(make):
        def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            own = _sorted_keys(frames)
            for begin in range(0, len(missed) if len(own) else 0, SEEDS):
                part = missed[begin : begin + SEEDS]
                yield pd.DataFrame([(*f, make(f, specs_of(settings[f[0]], f[1], most)[f[2]], own)) for f in part], columns=[*by, "made"])

        return run

    def locate(frame: pd.DataFrame) -> pd.DataFrame:
        total = np.cumsum(sum(np.frombuffer(x, np.int64) for x in frame["made"]))
        at = int(np.searchsorted(total, min(n, ks[int(frame["setting"].iloc[0])])))
        return frame[by].head(1).assign(bin=at, before=int(total[at - 1]) if at else 0)

    counted = blocks.mapInPandas(over(lambda f, spec, own: sum(np.bincount(h // width(spec), minlength=BINS) for h in _block_hashes(spec, own)).tobytes()), f"{keyed}, made binary")
    # one row for each function, whatever the number of keys
    bins = {(x.setting, x.seed, x.rep): (x.bin, x.before) for x in counted.groupBy(*by).applyInPandas(locate, f"{keyed}, bin int, before bigint").collect()}
    shared = spark.sparkContext.broadcast(bins)

    def inside(f, spec: HashSpec, own: np.ndarray) -> bytes:
        low = shared.value[f][0] * width(spec)
        return b"".join(h[(h >= low) & (h < low + width(spec))].tobytes() for h in _block_hashes(spec, own))

    def settle(frame: pd.DataFrame) -> pd.DataFrame:
        i, seed, j = (int(frame[c].iloc[0]) for c in by)
        spec = specs_of(settings[i], seed, most)[j]
        values = np.concatenate([np.frombuffer(x, np.int64) for x in frame["made"]])
        at = ks[i] - shared.value[i, seed, j][1] - 1
        return frame[by].head(1).assign(e=estimate(i, spec, np.partition(values, at)[at]))

    return blocks.mapInPandas(over(inside), f"{keyed}, made binary").groupBy(*by).applyInPandas(settle, f"{keyed}, e double")


def native_trials(keys: DataFrame, p: float, specs: list[HashSpec]) -> DataFrame:
    """The same for a few functions by column expressions in one scan: the two implementations check each other."""
    counts = keys.agg(F.count("*").alias("n"), *[F.count_if(hash_column(s, F.col("key")) < F.lit(s.threshold(p))).alias(f"c{i}") for i, s in enumerate(specs)])
    rows = F.array(*[F.struct(F.lit(s.family).alias("family"), F.lit(s.seed).cast("bigint").alias("seed"), (F.col(f"c{i}") / F.lit(p)).alias("estimate")) for i, s in enumerate(specs)])
    return counts.select("n", F.explode(rows).alias("t")).select("t.family", "t.seed", "n", "t.estimate", ((F.col("n") - F.col("t.estimate")) / F.col("n")).alias("rel_err"))


def error_stats(made: DataFrame, eps: float = 0.05) -> DataFrame:
    """By family: mean, deviation, sixth central moment, outliers, failures, and what only the successes would show."""
    center = made.groupBy("family").agg(F.avg("rel_err").alias("mean_err"))
    e = F.col("rel_err")
    return (
        made.join(F.broadcast(center), "family")
        .groupBy("family")
        .agg(
            F.count("*").alias("trials"), F.first("mean_err").alias("mean_err"), F.stddev_pop("rel_err").alias("sd"), F.avg(F.pow(e - F.col("mean_err"), 6)).alias("sixth_moment"),
            F.median(F.abs(e)).alias("median_abs"), F.max(F.abs(e)).alias("max_abs"), F.min(e).alias("min_err"), F.max(e).alias("max_err"),
            F.avg((F.abs(e) >= eps).cast("double")).alias("failure_rate"), F.stddev_pop(F.when(F.abs(e) < eps, e)).alias("sd_of_successes"),
        )
    )


def tabulation_band(made: DataFrame) -> DataFrame:
    """The band that the tabulation families' errors cover, and how many trials of each family fall outside of it."""
    band = made.where(F.col("family").isin(*TABULATION)).agg(F.min("rel_err").alias("low"), F.max("rel_err").alias("high"))
    return made.crossJoin(F.broadcast(band)).groupBy("family").agg(F.first("low").alias("low"), F.first("high").alias("high"), F.count_if(~F.col("rel_err").between(F.col("low"), F.col("high"))).alias("outside"), F.count("*").alias("trials"))


def error_histogram(made: DataFrame, reach: float, bins: int = 40) -> DataFrame:
    """Counts of errors in equal bins over (-reach, reach); bins 0 and bins + 1 hold what is beyond."""
    return made.groupBy("family", F.expr(f"width_bucket(rel_err, {-reach!r}D, {reach!r}D, {bins})").alias("bin")).agg(F.count("*").alias("n"))


def space_and_work(n: float, size: float, settings: tuple[Setting, ...], design: str) -> list[tuple[str, int, float, float, int]]:
    """(family, r, stored values, hash evaluations, bytes of tables) of one experiment on n keys."""
    words = {"simpletab": 8, "permtab": 9, "mixedtab": 20}
    return [(s.label, s.r, float(size * n if design == "threshold" else min(size, n)), float(n * s.r), s.r * 2048 * words.get(s.family, 0)) for s in settings]


#: The cost of one evaluation is that of many key look-ups; timed on fewer keys.
SLOW = (Setting("permtab"), Setting("digest"), Setting("poly"))


def timed_frame(keys: DataFrame, design: str, size: float, specs: list[HashSpec], n: int) -> DataFrame:
    """One experiment as a plan; the same for one function and for several, all in one scan.

    Threshold samples are counted in one aggregate. For bottom-k, rows that lie below four times the
    k-th value's place under no function are dropped before anything is exchanged.
    """
    r = len(specs)
    h = [hash_column(x, F.col("key")) for x in specs]
    if design == "threshold":
        return keys.agg(*[F.count_if(v < F.lit(x.threshold(size / r))).alias(f"c{i}") for i, (v, x) in enumerate(zip(h, specs, strict=True))])
    k = int(size / r)
    below = [v < F.lit(x.threshold(min(1.0, 4 * k / max(1, n)))) for v, x in zip(h, specs, strict=True)]
    some = below[0]
    for other in below[1:]:
        some = some | other
    cuts = F.array(*[F.lit(x.threshold(min(1.0, 4 * k / max(1, n)))) for x in specs])
    values = F.filter(F.transform("hs", lambda v, i: F.struct(i.alias("i"), v.alias("h"))), lambda x: x.h < F.get(cuts, x.i))
    # the few that are left are exchanged before their hashes are made again, as a column: one generated method for all would be too large
    near = keys.where(some).distinct().select(F.array(*h).alias("hs")).select(F.explode(values).alias("x")).select("x.i", "x.h")
    return near.groupBy("i").agg(F.slice(F.array_sort(F.collect_list("h")), 1, k).alias("hs")).agg(F.max(F.element_at("hs", -1)).alias("last"))


def time_per_trial(keys: DataFrame, design: str, size: float, settings: tuple[Setting, ...], runs: int, first_seed: int = 1) -> list[dict]:
    """Wall-clock seconds of one experiment in Spark, averaged over the runs, net of the scan: native columns."""

    def clock(frame: DataFrame) -> float:
        began = time.perf_counter()
        frame.collect()
        return time.perf_counter() - began

    n, most = keys.agg(F.count("*"), F.coalesce(F.max("key"), F.lit(0))).first()
    floor = min(clock(keys.agg(F.bit_xor("key"))) for _ in range(5))
    out = []
    for s in settings:
        taken = [clock(timed_frame(keys, design, size, specs_of(s, first_seed + run, most), n)) for run in range(runs + 1)]
        mean = float(np.mean(taken[1:]))  # the first run compiles
        net = max(0.0, mean - floor)
        out.append({"family": s.label, "design": design, "keys": n, "seconds": mean, "net": net, "floor": floor, "ns_per_key": 1e9 * net / max(n, 1), "runs": runs})
    return out
