"""Quality classifier: a generalised additive model with pairwise interactions.

Each feature of a text is cut into quantile bins. Boosting goes round the features; at each
turn a tree of at most four leaves over one feature's bins fits the current residuals and is
added to that feature's look-up table. Then pairs of features are ranked by what a split in
four quadrants would still gain, and the best get two-way tables in the same manner. A score
is the logistic of a sum of table entries, found for all rows of a batch at once.

The model is fitted on the driver to the features of a bounded hash sample of labelled rows
that are not held out (``TRAIN_ROWS``); scoring reads every whole text.

Edge cases: null and empty texts have all features 0 and get the score of those bins; with
no labelled rows, or one class only, the score is the base rate; repeated rows give repeated
results; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tallysieve.llm import textvec as tv
from tallysieve.llm.arrow_rows import map_rows, texts_of
from tallysieve.llm.labelled import fold, training_rows

TRAIN_ROWS = 20_000
MAIN_BINS, PAIR_BINS = 48, 12
NAMES = (
    "log_chars", "log_words", "word_length", "upper", "digits", "marks", "pipes", "exclaim", "rare_marks", "beyond_ascii",
    "distinct_words", "repeated_next", "top_word", "lines_log", "line_length", "repeated_lines", "short_words", "long_words", "stops", "mark_after_word",
)


def text_features(texts: list[str]) -> np.ndarray:
    """One row of shape statistics for each text; all from code points and word hashes of the chunk."""
    joined, cp, offsets = tv.codepoints(texts)
    n = len(texts)
    out = np.zeros((n, len(NAMES)))
    if not len(cp):
        return out
    cls = tv.char_classes()[cp]

    def share(flag: np.ndarray) -> np.ndarray:
        total = np.concatenate([[0], np.cumsum(flag)])
        return (total[offsets[1:]] - total[offsets[:-1]]).astype(float)

    size = np.maximum(np.diff(offsets), 1).astype(float)
    mark = cls == tv.OTHER
    usual = np.isin(cp, [ord(c) for c in ".,;:'\"-()?!"])
    inside = cls != tv.SPACE
    first = np.zeros(len(cp) + 1, bool)
    first[offsets] = True
    begins = inside & np.concatenate([[True], ~inside[:-1] | first[1 : len(cp)]])
    ends = inside & np.concatenate([~inside[1:] | first[1 : len(cp)], [True]])
    starts, stops = np.flatnonzero(begins), np.flatnonzero(ends) + 1
    words = tv.span_hashes(joined, cp, starts, stops)
    at = np.searchsorted(starts, offsets)
    length = stops - starts
    n_words = np.maximum(np.diff(at), 1).astype(float)

    def word_share(flag: np.ndarray) -> np.ndarray:
        total = np.concatenate([[0], np.cumsum(flag)])
        return (total[at[1:]] - total[at[:-1]]) / n_words

    same_next = np.zeros(len(words), bool)
    same_next[1:] = words[1:] == words[:-1]
    same_next[at[:-1][at[:-1] < len(words)]] = False
    line_break = (cp == 10) | first[: len(cp)]
    line_starts = np.flatnonzero(line_break)
    line_stops = np.append(line_starts[1:], len(cp))
    lines = tv.span_hashes(joined, cp, line_starts + (cp[line_starts] == 10), line_stops)
    lines_at = np.searchsorted(line_starts, offsets)
    distinct, top, repeated = np.zeros(n), np.zeros(n), np.zeros(n)
    for i in range(n):
        own = words[at[i] : at[i + 1]]
        if len(own):
            count = np.unique(own, return_counts=True)[1]
            distinct[i], top[i] = len(count) / len(own), count.max() / len(own)
        own = lines[lines_at[i] : lines_at[i + 1]]
        if len(own) > 1:
            repeated[i] = 1 - len(np.unique(own)) / len(own)
    upper = (cp >= 65) & (cp <= 90)
    chars, n_lines = np.diff(offsets).astype(float), np.maximum(np.diff(lines_at), 1).astype(float)
    last = cp[stops - 1] if len(stops) else np.zeros(0, np.uint32)
    out[:] = np.column_stack([
        np.log1p(chars), np.log1p(np.diff(at)), word_share(length), share(upper) / size, share(cls == tv.NUMBER) / size, share(mark) / size, share(cp == ord("|")) / size, share(cp == ord("!")) / size,
        share(mark & ~usual) / size, share(cp > 127) / size, distinct, word_share(same_next), top, np.log1p(np.diff(lines_at)), np.log1p(chars / n_lines), repeated, word_share(length <= 3), word_share(length >= 12),
        share((cp == ord(".")) | (cp == ord("?"))) / n_words, word_share(np.isin(last, [ord(c) for c in "#$%&*!|@^~"])),
    ])
    out[chars == 0] = 0.0
    return out


@dataclass
class Model:
    base: float = 0.0
    cuts: list[np.ndarray] = field(default_factory=list)
    tables: list[np.ndarray] = field(default_factory=list)
    pair_cuts: list[np.ndarray] = field(default_factory=list)
    pairs: list[tuple[int, int, np.ndarray]] = field(default_factory=list)

    def scores(self, x: np.ndarray) -> np.ndarray:
        total = np.full(len(x), self.base)
        for j, (cut, table) in enumerate(zip(self.cuts, self.tables, strict=True)):
            total += table[np.searchsorted(cut, x[:, j], "right")]
        if self.pairs:
            coarse = [np.searchsorted(cut, x[:, j], "right") for j, cut in enumerate(self.pair_cuts)]
            for a, b, table in self.pairs:
                total += table[coarse[a], coarse[b]]
        return 1 / (1 + np.exp(-np.clip(total, -40, 40)))


def _cuts(values: np.ndarray, bins: int) -> np.ndarray:
    return np.unique(np.quantile(values, np.arange(1, bins) / bins))


def _leaf(g: float, h: float, ridge: float) -> float:
    return g / (h + ridge)


def _shallow_tree(g: np.ndarray, h: np.ndarray, ridge: float, depth: int = 2) -> np.ndarray:
    """Values over ordered bins of the tree that best fits gradient g with curvature h."""
    if depth == 0 or len(g) < 2:
        return np.full(len(g), _leaf(g.sum(), h.sum(), ridge))
    left_g, left_h = np.cumsum(g)[:-1], np.cumsum(h)[:-1]
    right_g, right_h = g.sum() - left_g, h.sum() - left_h
    gain = left_g**2 / (left_h + ridge) + right_g**2 / (right_h + ridge)
    cut = int(np.argmax(gain)) + 1
    if gain[cut - 1] <= g.sum() ** 2 / (h.sum() + ridge) + 1e-9:
        return np.full(len(g), _leaf(g.sum(), h.sum(), ridge))
    return np.concatenate([_shallow_tree(g[:cut], h[:cut], ridge, depth - 1), _shallow_tree(g[cut:], h[cut:], ridge, depth - 1)])


def _quadrants(g: np.ndarray, h: np.ndarray, ridge: float) -> tuple[float, np.ndarray]:
    """Best split of a two-way table in four quadrants: its gain and its values."""
    cum_g, cum_h = g.cumsum(0).cumsum(1), h.cumsum(0).cumsum(1)
    corners = lambda c: (c[:-1, :-1], c[:-1, -1:] - c[:-1, :-1], c[-1:, :-1] - c[:-1, :-1], c[-1, -1] - c[:-1, -1:] - c[-1:, :-1] + c[:-1, :-1])
    if min(g.shape) < 2:
        return 0.0, np.zeros(g.shape)
    parts = list(zip(corners(cum_g), corners(cum_h), strict=True))
    gain = sum(a**2 / (b + ridge) for a, b in parts)
    i, j = np.unravel_index(int(np.argmax(gain)), gain.shape)
    value = np.empty(g.shape)
    (v00, v01, v10, v11) = (_leaf(a[i, j], b[i, j], ridge) for a, b in parts)
    value[: i + 1, : j + 1], value[: i + 1, j + 1 :], value[i + 1 :, : j + 1], value[i + 1 :, j + 1 :] = v00, v01, v10, v11
    return float(gain[i, j] - cum_g[-1, -1] ** 2 / (cum_h[-1, -1] + ridge)), value


def fit(x: np.ndarray, y: np.ndarray, rounds: int = 150, pair_rounds: int = 80, n_pairs: int = 8, rate: float = 0.1, ridge: float = 2.0) -> Model:
    mean = float(y.mean()) if len(y) else 0.5
    base = float(np.log((mean + 1e-3) / (1 - mean + 1e-3)))
    if not len(y) or y.min() == y.max():
        return Model(base)
    f = x.shape[1]
    cuts = [_cuts(x[:, j], MAIN_BINS) for j in range(f)]
    bins = [np.searchsorted(cut, x[:, j], "right") for j, cut in enumerate(cuts)]
    tables = [np.zeros(len(cut) + 1) for cut in cuts]
    total = np.full(len(y), base)
    chance = lambda: 1 / (1 + np.exp(-np.clip(total, -40, 40)))
    for _ in range(rounds):
        for j in range(f):
            p = chance()
            g, h = (np.bincount(bins[j], v, minlength=len(tables[j])) for v in (y - p, p * (1 - p)))
            step = rate * _shallow_tree(g, h, ridge)
            tables[j] += step
            total += step[bins[j]]
    pair_cuts = [_cuts(x[:, j], PAIR_BINS) for j in range(f)]
    coarse = [np.searchsorted(cut, x[:, j], "right") for j, cut in enumerate(pair_cuts)]
    widths = [len(cut) + 1 for cut in pair_cuts]

    def grid(a: int, b: int, v: np.ndarray) -> np.ndarray:
        return np.bincount(coarse[a] * widths[b] + coarse[b], v, minlength=widths[a] * widths[b]).reshape(widths[a], widths[b])

    p = chance()
    rank = sorted(((-_quadrants(grid(a, b, y - p), grid(a, b, p * (1 - p)), ridge)[0], a, b) for a, b in combinations(range(f), 2)))
    chosen = [(a, b, np.zeros((widths[a], widths[b]))) for gain, a, b in rank[:n_pairs] if gain < 0]
    for _ in range(pair_rounds):
        for a, b, table in chosen:
            p = chance()
            step = rate * _quadrants(grid(a, b, y - p), grid(a, b, p * (1 - p)), ridge)[1]
            table += step
            total += step[coarse[a], coarse[b]]
    return Model(base, cuts, tables, pair_cuts, chosen)


def _in_pieces(texts: list[str]) -> np.ndarray:
    parts = [text_features(texts[a:b]) for a, b in tv.chunked(texts)]
    return np.concatenate(parts) if parts else np.zeros((0, len(NAMES)))


def fit_frame(docs: DataFrame, labels: DataFrame, bound: int = TRAIN_ROWS, text: str = "text", key: str = "doc_id", target: str = "quality") -> Model:
    rows = training_rows(docs, labels, target, bound, text, key)

    def make():
        return lambda texts, y: {"x": pa.array(list(_in_pieces(texts_of(texts))), pa.list_(pa.float64())), "y": pa.array(y, pa.int32())}

    sample = map_rows(rows, ["text", "y"], make, "x array<double>, y int").collect()
    x = np.array([r.x for r in sample], float).reshape(-1, len(NAMES))
    y = np.array([r.y for r in sample], float)
    order = np.lexsort((*x.T, y)) if len(y) else np.zeros(0, np.int64)  # the rows' order must not matter
    return fit(x[order], y[order])


def score_frame(docs: DataFrame, model: Model, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(key, score) of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        def work(keys, texts):
            return {"k": pa.array(keys), "score": pa.array(shared.value.scores(_in_pieces(texts_of(texts))), pa.float64())}

        return work

    return map_rows(docs, [key, text], make, f"k {docs.schema[key].dataType.simpleString()}, score double").withColumnRenamed("k", key)


def quality_digest(scored: DataFrame, key: str = "doc_id", threshold: float = 0.3) -> DataFrame:
    return scored.select(key, (fold(F.col(key)) == 0).alias("held_out"), "score", F.when(F.col("score") >= threshold, 1).otherwise(0).alias("predicted"))
