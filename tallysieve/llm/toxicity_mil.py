"""Toxicity by multiple-instance learning.

A document is a bag of sentences. A sentence's score is logistic in the words it holds, their
beginnings, and beginnings that several of its words share; a document is toxic unless all its sentences are not (noisy-or):
P = 1 - prod(1 - p). Weights are fitted to document labels alone, and the same sentence
scores then tell where the offence is. In the fit, a weight is drawn to the log odds of its
feature between toxic and other documents, the more the more documents have it.

The model is fitted on the driver to a bounded hash sample of labelled rows that are not
held out (``TRAIN_ROWS``); scoring reads every whole text.

Edge cases: null and empty texts have no sentence and score 0; text without letters scores
as plain sentences do; with no labelled rows, or one class only, the score is the base rate;
repeated rows give repeated results; an empty table gives an empty result.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterable
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tallysieve.llm.arrow_rows import keep_rows, map_rows, release_memory, texts_of
from tallysieve.llm.labelled import fold, training_rows
from tallysieve.llm.tables import Scratch

TRAIN_ROWS = 12_000
FEATURES = 6_000
#: Lengths of the beginnings of longer words; the one of which repeats in a sentence count; documents at which a feature's log odds count half.
PREFIXES, SHARED_PREFIX, HALF = (4, 5, 8), 5, 20
#: Distinct words remembered in a task before the memo starts anew.
MEMO = 300_000
_SENTENCE = re.compile(r"[^.!?\n]+[.!?\n]*")
_WORD = re.compile(r"[^\W\d_]+")


def sentences(text: str) -> list[tuple[int, int]]:
    return [m.span() for m in _SENTENCE.finditer(text)]


def beginnings(word: str) -> list[str]:
    """A word and the beginnings of it that are features, marked so that they differ from words."""
    return [word, *(f"{word[:n]}*" for n in PREFIXES if len(word) > n)]


def shared_beginnings(words: Iterable[str]) -> list[str]:
    """Beginnings that two, and that three or more, of a sentence's words have."""
    count = Counter(w[:SHARED_PREFIX] for w in words if len(w) > SHARED_PREFIX)
    return [f"{p}*{n}" for p, many in count.items() for n in (2, 3) if many >= n]


def features_of(words: list[str]) -> set[str]:
    """The features of a sentence's lower-cased words."""
    return {f for w in set(words) for f in beginnings(w)}.union(shared_beginnings(words))


@dataclass
class Model:
    weights: dict[str, float] = field(default_factory=dict)
    bias: float = -6.0

    def sentence_logit(self, words: list[str], memo: dict[str, tuple[tuple[str, ...], str]]) -> float | None:
        """Of a sentence's lower-cased words; None if the model knows none of their features. The
        memo has for each word its known features, and its beginning if that is known to repeat."""
        known: set[str] = set()
        begun: dict[str, int] = {}
        for w in words:
            own = memo.get(w)
            if own is None:
                if len(memo) >= MEMO:
                    memo.clear()
                start = w[:SHARED_PREFIX] if len(w) > SHARED_PREFIX else ""
                repeats = f"{start}*2" in self.weights or f"{start}*3" in self.weights
                own = memo[w] = tuple(f for f in beginnings(w) if f in self.weights), start if start and repeats else ""
            if own[0]:
                known.update(own[0])
            if own[1]:
                begun[own[1]] = begun.get(own[1], 0) + 1
        for start, many in begun.items():
            known.update(f for n in (2, 3) if many >= n and (f := f"{start}*{n}") in self.weights)
        return self.bias + sum(self.weights[f] for f in sorted(known)) if known else None

    def spans(self, text: str, memo: dict[str, tuple[str, ...]]) -> list[tuple[int, int, float]]:
        """Sentences with their scores; each is lowered by itself, so that offsets stay those of the text."""
        out, plain = [], _sigmoid(self.bias)
        for s, e in sentences(text):
            logit = self.sentence_logit(_WORD.findall(text[s:e].lower()), memo)
            out.append((s, e, plain if logit is None else _sigmoid(logit)))
        return out

    def score(self, spans: list[tuple[int, int, float]]) -> float:
        return -math.expm1(sum(math.log1p(-min(p, 1 - 1e-12)) for _, _, p in spans)) if spans else 0.0


def _sigmoid(z: float) -> float:
    return 1.0 / (1.0 + math.exp(-min(max(z, -40.0), 40.0)))


def document_counts(texts: Iterable[str]) -> Counter:
    """In how many of the texts each feature occurs."""
    total: Counter = Counter()
    for text in texts:
        total.update(set().union(*(features_of(_WORD.findall(text[s:e].lower())) for s, e in sentences(text))))
    return total


def encoded(text: str, index: dict[str, int]) -> tuple[list[list[int]], int]:
    """Known features of the sentences that have some, and the number of sentences that have none."""
    held, plain = [], 0
    for s, e in sentences(text):
        own = sorted(index[f] for f in features_of(_WORD.findall(text[s:e].lower())) if f in index)
        if own:
            held.append(own)
        else:
            plain += 1
    return held, plain


def log_odds(c0: float, c1: float, n0: float, n1: float) -> float:
    """Of a feature that c1 of n1 toxic and c0 of n0 other documents have, drawn to 0 where few have it."""
    odds = math.log((c1 + 0.5) / (n1 + 1)) - math.log((c0 + 0.5) / (n0 + 1))
    return odds * (c0 + c1) / (c0 + c1 + HALF)


@dataclass
class Bags:
    """Documents as arrays: the features of their sentences one after the other (only of sentences that have some)."""

    columns: np.ndarray  # features of all sentences
    sizes: np.ndarray  # features of each sentence
    held: np.ndarray  # sentences of each document
    plain: np.ndarray  # sentences of each document that have none

    @classmethod
    def of(cls, bags: list[tuple[list[list[int]], int]]) -> Bags:
        return cls(
            np.array([f for own, _ in bags for one in own for f in one], np.int32), np.array([len(one) for own, _ in bags for one in own], np.int32),
            np.array([len(own) for own, _ in bags], np.int32), np.array([p for _, p in bags], np.int32),
        )


#: Power of the ratio of the labels by which the rarer one counts: in threefold cross-validation within the training
#: rows of sf0.1 the least that found nine tenths of the toxic documents (0.5: 89.5 %, 0.75: 90.3 %, 1: 92.0 %, with 4, 5 and 8 false ones of 2,803).
LIFT = 0.75
#: Features looked at together in the fit, so that its arrays stay in the cache.
FIT_STEP = 1 << 18


def fit_bags(names: list[str], bags: Bags, labels: np.ndarray, prior: list[float] | None = None, steps: int = 300, rate: float = 0.08, decay: float = 5e-4) -> Model:
    """Gradient steps on the noisy-or likelihood from the given weights, which also draw; the rarer label counts for more."""
    y = labels.astype(float)
    if not len(y) or y.min() == y.max():
        rate_of = float(y.mean()) if len(y) else 0.0
        return Model({}, float(np.log((rate_of + 1e-3) / (1 - rate_of + 1e-3))))
    owner, plain = np.repeat(np.arange(len(y)), bags.held), bags.plain.astype(float)
    at = np.concatenate([[0], np.cumsum(bags.sizes)])
    cuts = np.unique(np.searchsorted(at, np.arange(0, at[-1] + FIT_STEP, FIT_STEP)).clip(0, len(owner)))
    blocks = [(int(a), int(b), bags.columns[at[a] : at[b]], at[a:b] - at[a], bags.sizes[a:b]) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
    lift = float((y == 0).sum() / (y == 1).sum()) ** LIFT
    start = np.array(prior, float) if prior is not None else np.zeros(len(names))
    w, bias, z = start.copy(), -6.0, np.zeros(len(owner))
    m, v, mb, vb = np.zeros(len(names)), np.zeros(len(names)), 0.0, 0.0
    for step in range(1, steps + 1):
        for a, b, columns, first, _ in blocks:
            z[a:b] = np.add.reduceat(w[columns], first)
        p, base = 1 / (1 + np.exp(-np.clip(z + bias, -40, 40))), 1 / (1 + np.exp(-bias))
        log_none = np.bincount(owner, np.log1p(-np.minimum(p, 1 - 1e-12)), minlength=len(y)) + plain * np.log1p(-base)
        some = np.maximum(-np.expm1(log_none), 1e-9)
        pull = np.where(y == 1, -(1 - some) / some * lift, 1.0)
        dz = pull[owner] * p
        gw = decay * (w - start)
        for a, b, columns, _, sizes in blocks:
            gw += np.bincount(columns, np.repeat(dz[a:b], sizes), len(names)) / len(y)
        gb = (dz.sum() + (pull * plain * base).sum()) / len(y)
        m, v = 0.9 * m + 0.1 * gw, 0.999 * v + 0.001 * gw * gw
        mb, vb = 0.9 * mb + 0.1 * gb, 0.999 * vb + 0.001 * gb * gb
        scale = rate * np.sqrt(1 - 0.999**step) / (1 - 0.9**step)
        w = w - scale * m / (np.sqrt(v) + 1e-8)
        bias -= scale * mb / (np.sqrt(vb) + 1e-8)
    return Model({f: float(x) for f, x in zip(names, w, strict=True) if abs(x) > 1e-3}, float(bias))


def fit_encoded(names: list[str], bags: list[tuple[list[list[int]], int]], labels: list[int], prior: list[float] | None = None) -> Model:
    """The same from lists, as ``encoded`` makes them."""
    return fit_bags(names, Bags.of(bags), np.array(labels), prior)


def fit_frame(docs: DataFrame, labels: DataFrame, bound: int = TRAIN_ROWS, features: int = FEATURES, text: str = "text", key: str = "doc_id", target: str = "toxic") -> Model:
    """Features are counted and looked up where the sample's rows are; the driver gets counts and indices only.

    Kept are those whose document counts differ most between the labels, for their variance.
    """
    scratch = Scratch(docs.sparkSession)
    try:
        return _fit(scratch, docs, labels, bound, features, text, key, target)
    finally:
        scratch.close()


def _fit(scratch: Scratch, docs: DataFrame, labels: DataFrame, bound: int, features: int, text: str, key: str, target: str) -> Model:
    rows = scratch.held(training_rows(docs, labels, target, bound, text, key))
    size = {r.y: r.n for r in rows.groupBy("y").agg(F.count("*").alias("n")).collect()}
    n0, n1 = (float(max(size.get(y, 0), 1)) for y in (0, 1))

    def count():
        def work(texts, y):
            one = [document_counts(t for t, label in zip(texts, y, strict=True) if label == want) for want in (0, 1)]
            names = list(one[0] | one[1])
            return {"f": pa.array(names, pa.string()), "c0": pa.array([one[0][f] for f in names], pa.int64()), "c1": pa.array([one[1][f] for f in names], pa.int64())}

        return work

    counted = map_rows(rows, ["text", "y"], count, "f string, c0 bigint, c1 bigint").groupBy("f").agg(F.sum("c0").alias("c0"), F.sum("c1").alias("c1")).where("c0 + c1 >= 4")
    mean = (F.col("c0") + F.col("c1")) / F.lit(n0 + n1)
    strength = F.abs(F.col("c1") / n1 - F.col("c0") / n0) / F.sqrt(mean * (1 - mean) * F.lit(1 / n0 + 1 / n1) + 1e-9)
    found = counted.orderBy(F.desc(strength), "f").limit(features).collect()
    names, prior = [r.f for r in found], [log_odds(r.c0, r.c1, n0, n1) for r in found]
    shared = docs.sparkSession.sparkContext.broadcast({f: i for i, f in enumerate(names)})

    def look_up():
        def work(texts, y):
            own = [Bags.of([encoded(t, shared.value)]) for t in texts]
            lists = lambda arrays: pa.array([x.tobytes() for x in arrays], pa.binary())
            return {"columns": lists(x.columns for x in own), "sizes": lists(x.sizes for x in own), "plain": pa.array([int(x.plain[0]) for x in own], pa.int32()), "y": pa.array(y, pa.int32())}

        return work

    # bounded by the sample; as arrays, and in an order that does not hang on the partitions
    sample = map_rows(rows, ["text", "y"], look_up, "columns binary, sizes binary, plain int, y int").orderBy("y", "plain", "sizes", "columns").toArrow()
    joined = lambda name: np.frombuffer(b"".join(x.as_py() for x in sample[name]), np.int32)
    held = np.array([len(x.as_py()) // 4 for x in sample["sizes"]], np.int32)
    bags, y = Bags(joined("columns"), joined("sizes"), held, sample["plain"].to_numpy()), sample["y"].to_numpy()
    del sample
    try:
        return fit_bags(names, bags, y, prior)
    finally:
        del bags
        release_memory()


_FOUND = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("score", pa.float64())]))


def score_frame(docs: DataFrame, model: Model, text: str = "text", key: str = "doc_id", report: float = 0.5) -> DataFrame:
    """(key, score, n_sentences, offending): offending has the sentences that score ``report`` or more."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        own, memo = shared.value, {}

        def work(keys, texts):
            spans = [own.spans(t, memo) for t in texts_of(texts)]
            return {
                "k": pa.array(keys),
                "score": pa.array([own.score(s) for s in spans], pa.float64()),
                "n_sentences": pa.array([len(s) for s in spans], pa.int64()),
                "offending": pa.array([[{"start": a, "end": b, "score": float(p)} for a, b, p in s if p >= report] for s in spans], _FOUND),
            }

        return work

    kind = docs.schema[key].dataType.simpleString()
    schema = f"k {kind}, score double, n_sentences bigint, offending array<struct<start:bigint,end:bigint,score:double>>"
    return map_rows(docs, [key, text], make, schema).withColumnRenamed("k", key)


def toxicity_digest(scored: DataFrame, key: str = "doc_id", threshold: float = 0.5) -> DataFrame:
    return scored.select(key, (fold(F.col(key)) == 0).alias("held_out"), "score", F.when(F.col("score") >= threshold, 1).otherwise(0).alias("predicted"), "n_sentences", F.size("offending").cast("bigint").alias("n_offending"))


def without_toxic(docs: DataFrame, model: Model, text: str = "text", threshold: float = 0.5) -> DataFrame:
    """The documents that score less than the threshold, decided row by row where they are: a row
    without an id, or one whose id other rows have too, is judged by its own text."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        own, memo = shared.value, {}
        return lambda texts: [own.score(own.spans(t, memo)) < threshold for t in texts_of(texts)]

    return keep_rows(docs, text, make)
