"""Token-ID files compressed by a grammar of id pairs (Re-Pair), with random access.

Documents are dealt to files by ranges of their key, in order. The ids of a file's documents
(each ended by ``END``) are cut into shards of about ``SHARD`` ids, so that a worker's memory
is bounded; in each shard the most frequent pairs of neighbouring ids are replaced by new
symbols, again and again, until no pair occurs ``LEAST`` times. A shard stores its rules (the
two symbols of each new one), the expansion length of each rule, the remaining symbols, where
each document starts, and a coarse index from id offsets to symbols: any document or range of
ids is decoded without the rest.

The container is Parquet, written by Spark, so that a retried task leaves one whole file and
any store that Spark writes to will do. One row is a shard:

    part int (number of the file), shard int (in the file), first_start bigint (ids of the file before it), keys array,
    starts binary (<u4, ids of the shard before each document, then their sum), rules binary (<u4 pairs), lengths binary (<u4),
    symbols binary (<u2 or <u4 as wide says), marks binary (<u4: ids before every 1,024th symbol), wide int

Edge cases: null and empty texts are the end id alone; null keys come last; rows of equal
keys are ordered by their texts; a document longer than a shard's usual size is a shard
alone; an empty table gives no shards; columns other than key and text are not read.
"""

from __future__ import annotations

import hashlib
import os
import re
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from tallysieve.llm import textvec as tv
from tallysieve.llm.bpe_codec import TokenMemo

END = 0
#: Ids of a shard, about; rules made in one round at most; how often a pair must occur to be frequent.
SHARD = 1 << 19
RULES_A_ROUND, LEAST = 2048, 64
MARK = 1024


def _chosen(pairs: np.ndarray, counts: np.ndarray, most: int) -> np.ndarray:
    """Which of the frequent pairs (left << 32 | right) are replaced in this round: the most frequent
    first, each symbol on one side only, so that no two replacements overlap."""
    left: set[int] = set()
    right: set[int] = set()
    out: list[int] = []
    for i in np.lexsort((pairs, -counts))[:most].tolist():
        a, b = int(pairs[i]) >> 32, int(pairs[i]) & 0xFFFFFFFF
        if a not in right and b not in left and (a != b or a not in left and b not in right):
            left.add(a)
            right.add(b)
            out.append(i)
    return np.array(out, np.int64)


def _frequent(left: np.ndarray, right: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(places, numbers, pairs, counts): the places of pairs that occur ``least`` times, and which pair each holds.

    Hashed counters find what is worth a look; a counter that holds one pair only counts it
    exactly, and the pairs of the others are counted by themselves.
    """
    bits = max(10, min(20, len(left).bit_length()))
    slot = (left * np.uint32(0x9E3779B1) + right * np.uint32(0x85EBCA77)) >> np.uint32(32 - bits)
    hot = np.flatnonzero(np.bincount(slot, minlength=1 << bits) >= least)
    number = np.full(1 << bits, -1, np.int32)
    number[hot] = np.arange(len(hot))
    number = number[slot]
    at = np.flatnonzero(number >= 0)
    own = number[at]
    pair = left[at].astype(np.uint64) << np.uint64(32) | right[at]
    one = np.zeros(len(hot), np.uint64)
    one[own] = pair
    mixed = np.zeros(len(hot), bool)
    mixed[own[one[own] != pair]] = True
    # pairs that share a counter get numbers of their own behind those of the counters
    shared = np.flatnonzero(mixed[own])
    values, inverse = np.unique(pair[shared], return_inverse=True)
    own[shared] = len(hot) + inverse
    pairs = np.concatenate([one, values])
    counts = np.bincount(own, minlength=len(pairs))
    keep = counts[own] >= least
    return at[keep], own[keep], pairs, counts


def compress(ids: np.ndarray, rules_a_round: int = RULES_A_ROUND, least: int = LEAST) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(rules, lengths, symbols): symbols below base (the largest id + 1) are ids; base + r stands for rule r.

    Rounds go on until no pair occurs ``least`` times. In a round each id is given to one side only, the left
    or the right of pairs, so that pairs replaced together cannot overlap; a pair of twice the
    same id is taken by turns. The sequence is a linked list, and after the first round only
    places are looked at that held a frequent pair or stand beside a new symbol: a pair never
    becomes more frequent once both its symbols are there.
    """
    base, n = int(ids.max()) + 1 if len(ids) else 1, len(ids)
    seq = np.append(ids.astype(np.uint32), np.uint32(0))
    after, before = np.arange(1, n + 2, dtype=np.int32), np.arange(-1, n, dtype=np.int32)
    rules: list[np.ndarray] = []
    places, first_new = np.arange(max(n - 1, 0)), base
    left, right = seq[: max(n - 1, 0)], seq[1 : max(n, 1)]
    while len(places):
        at, own, pairs, counts = _frequent(left, right, least)
        at = places[at]
        frequent = np.flatnonzero(counts >= least)
        chosen = frequent[_chosen(pairs[frequent], counts[frequent], rules_a_round)]
        if not len(chosen):
            break
        chosen = chosen[np.argsort(pairs[chosen])]
        rule = np.full(len(pairs), -1, np.int64)
        rule[chosen] = np.arange(len(chosen))
        rule = rule[own]
        pick = np.flatnonzero(rule >= 0)
        to, rule = at[pick], rule[pick]
        same = seq[to] == seq[after[to]]
        if same.any():  # runs of one id: every second place
            begin = np.flatnonzero(np.concatenate([[True], after[to[:-1]] != to[1:]]))
            turn = np.arange(len(to)) - np.repeat(begin, np.diff(np.append(begin, len(to))))
            use = ~same | (turn % 2 == 0)
            to, rule = to[use], rule[use]
        gone = after[to]
        seq[to] = first_new + rule
        after[to] = after[gone]
        before[after[to]] = to
        after[gone] = -1
        rules.append(pairs[chosen])
        first_new += len(chosen)
        look = np.zeros(n + 1, bool)
        look[at] = look[to] = look[before[to]] = True  # before the first one is the unused last place
        places = np.flatnonzero(look)
        places = places[(after[places] >= 0) & (after[places] < n)]
        left, right = seq[places], seq[after[places]]
    pairs = np.concatenate(rules) if rules else np.zeros(0, np.uint64)
    made = np.stack([pairs >> np.uint64(32), pairs & np.uint64(0xFFFFFFFF)], axis=1).astype(np.uint32)
    size = np.ones(base + len(made), np.int64)
    done = base
    for block in rules:  # the rules of a round use symbols of those before
        own = made[done - base : done - base + len(block)]
        size[done : done + len(block)] = size[own[:, 0]] + size[own[:, 1]]
        done += len(block)
    return made, size[base:].astype(np.uint32), seq[:n][after[:n] >= 0]


class Expansion:
    """What the symbols of a shard stand for: the ids of all rules in one pool."""

    def __init__(self, base: int, rules: np.ndarray, lengths: np.ndarray):
        self.base, self.rules = base, rules.astype(np.int64)
        self.length = np.concatenate([np.ones(base, np.int64), lengths.astype(np.int64)])
        self.begin = np.concatenate([np.arange(base), base + np.cumsum(lengths, dtype=np.int64) - lengths])
        # frequent pairs have short expansions; for others than this writer's rules the pool might not be small
        self.pool = None if int(lengths.sum(dtype=np.int64)) > 1 << 24 else np.empty(base + int(lengths.sum(dtype=np.int64)), np.uint32)
        if self.pool is not None:
            pool, begin, length = self.pool, self.begin.tolist(), self.length.tolist()
            pool[:base] = np.arange(base)
            for r, (a, b) in enumerate(self.rules.tolist(), base):
                at, middle = begin[r], begin[r] + length[a]
                pool[at:middle] = pool[begin[a] : begin[a] + length[a]]
                pool[middle : at + length[r]] = pool[begin[b] : begin[b] + length[b]]

    def __call__(self, symbols: np.ndarray) -> np.ndarray:
        out = symbols.astype(np.int64)
        if self.pool is not None:
            return tv.spread(self.pool, self.begin[out], self.length[out])[0]
        while len(out) and (out >= self.base).any():  # all rules at once, again and again
            big = out >= self.base
            width = np.where(big, 2, 1)
            where = np.cumsum(width) - width
            new = np.empty(int(width.sum()), np.int64)
            new[where[~big]] = out[~big]
            pair = self.rules[out[big] - self.base]
            new[where[big]], new[where[big] + 1] = pair[:, 0], pair[:, 1]
            out = new
        return out.astype(np.uint32)


def expand(base: int, rules: np.ndarray, lengths: np.ndarray, symbols: np.ndarray) -> np.ndarray:
    """The ids that the symbols stand for."""
    return Expansion(base, rules, lengths)(symbols)


def pack(keys: list, ids: np.ndarray, starts: np.ndarray) -> dict:
    """A shard's stored form; starts: ids before each document, then their sum."""
    base = int(ids.max()) + 1 if len(ids) else 1
    rules, lengths, symbols = compress(ids)
    sizes = np.concatenate([np.ones(base, np.int64), lengths.astype(np.int64)])
    before = np.cumsum(sizes[symbols]) - sizes[symbols] if len(symbols) else np.zeros(0, np.int64)
    wide = 4 if len(symbols) and int(symbols.max()) > 0xFFFF else 2
    return {
        "keys": keys, "starts": starts.astype("<u4").tobytes(), "base": base, "rules": rules.astype("<u4").tobytes(), "lengths": lengths.astype("<u4").tobytes(),
        "symbols": symbols.astype(f"<u{wide}").tobytes(), "marks": before[::MARK].astype("<u4").tobytes(), "wide": wide,
    }


class Shard:
    """Reads a stored shard."""

    def __init__(self, row: dict):
        self.keys, self.base = row["keys"], row["base"]
        self.starts = np.frombuffer(row["starts"], "<u4").astype(np.int64)
        self.rules = np.frombuffer(row["rules"], "<u4").reshape(-1, 2)
        self.lengths = np.frombuffer(row["lengths"], "<u4")
        self.symbols = np.frombuffer(row["symbols"], f"<u{row['wide']}")
        self.marks = np.frombuffer(row["marks"], "<u4").astype(np.int64)
        self.expansion = Expansion(self.base, self.rules, self.lengths)

    def all_ids(self) -> np.ndarray:
        return self.expansion(self.symbols)

    def ids(self, begin: int, end: int) -> np.ndarray:
        """Ids begin .. end of the shard: from the last mark at or before them, only the symbols that reach them."""
        if end <= begin:
            return np.zeros(0, np.uint32)
        i = (int(np.searchsorted(self.marks, begin, "right")) - 1) * MARK
        offset = int(self.marks[i // MARK])
        j = min(len(self.symbols), int(np.searchsorted(self.marks, end, "left")) * MARK)
        own = self.symbols[i:j].astype(np.int64)
        size = self.expansion.length[own]
        stop = offset + np.cumsum(size)
        a, b = int(np.searchsorted(stop, begin, "right")), int(np.searchsorted(stop, end, "left")) + 1
        first = int(stop[a] - size[a])
        return self.expansion(own[a:b])[begin - first : end - first]

    def document(self, i: int) -> np.ndarray:
        return self.ids(int(self.starts[i]), int(self.starts[i + 1]))


#: Distinct pre-tokens that a worker process remembers before its memo starts anew.
MEMO = 1_200_000
_encoders: dict[bytes, TokenMemo] = {}


def library_encoder(vocabulary: str) -> TokenMemo:
    """An encoder made of the tokenizers library: it encodes each distinct pre-token once, and the
    memo gives its ids wherever it occurs. Ids are those of encoding the whole text as plain text
    (added tokens are not looked for), since the library merges within pre-tokens only. A worker process keeps its encoder from task to task."""
    name = hashlib.blake2b(vocabulary.encode(), digest_size=16).digest()
    if name not in _encoders:
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        tokenizer = Tokenizer.from_str(vocabulary)
        tokenizer.encode_special_tokens = True
        _encoders.clear()
        _encoders[name] = TokenMemo(lambda words: [e.ids for e in tokenizer.encode_batch_fast(words, add_special_tokens=False)], limit=MEMO)
    return _encoders[name]


class DefaultEncoder:
    """Encodes as the library's default does: the vocabulary's added tokens are taken out of a text
    first. Texts that hold one are left to the library, all others take the memo."""

    def __init__(self, vocabulary: str):
        from tokenizers import Tokenizer

        self.plain = library_encoder(vocabulary)
        self.tokenizer = Tokenizer.from_str(vocabulary)
        added = [t.content for t in self.tokenizer.get_added_tokens_decoder().values() if t.content]
        self.added = re.compile("|".join(map(re.escape, added))) if added else None

    def __call__(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        held = self.exceptions(texts)
        if not held:
            return self.plain(texts)
        own = dict(zip(held, (np.array(e.ids, np.uint32) for e in self.tokenizer.encode_batch_fast([texts[i] for i in held], add_special_tokens=False)), strict=True))
        ids, at = self.plain(["" if i in own else t for i, t in enumerate(texts)])
        parts = [own[i] if i in own else ids[at[i] : at[i + 1]] for i in range(len(texts))]
        return np.concatenate(parts), np.concatenate([[0], np.cumsum([len(p) for p in parts])])


    def exceptions(self, texts: list[str]) -> list[int]:
        """Which texts hold an added token."""
        return [i for i, t in enumerate(texts) if self.added.search(t)] if self.added else []

    def counts(self, texts: list[str], chunk: tv.Chunk | None = None) -> np.ndarray:
        """Ids of each text; the chunk is that of the texts, if there is one already."""
        out = self.plain.counts(chunk or tv.Chunk(texts))
        for i in self.exceptions(texts):
            out[i] = len(self.tokenizer.encode(texts[i], add_special_tokens=False).ids)
        return out


_defaults: dict[bytes, DefaultEncoder] = {}


def default_encoder(vocabulary: str) -> DefaultEncoder:
    """The encoder of the store; a worker process keeps it from task to task."""
    name = hashlib.blake2b(vocabulary.encode(), digest_size=16).digest()
    if name not in _defaults:
        _defaults.clear()
        _defaults[name] = DefaultEncoder(vocabulary)
    return _defaults[name]


_STORED = "shard int, first_start bigint, keys array<{k}>, starts binary, base int, rules binary, lengths binary, symbols binary, marks binary, wide int"
_ARROW = [("shard", pa.int32()), ("first_start", pa.int64()), ("starts", pa.binary()), ("base", pa.int32()), ("rules", pa.binary()), ("lengths", pa.binary()), ("symbols", pa.binary()), ("marks", pa.binary()), ("wide", pa.int32())]


def write_store(docs: DataFrame, vocabulary: str, path: str, text: str = "text", key: str = "doc_id", files: int | None = None, shard: int = SHARD) -> None:
    """Encode all texts and write them in ascending order of the key."""
    spark = docs.sparkSession
    files = files or max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    shared = spark.sparkContext.broadcast(vocabulary)
    ordered = docs.select(docs[key].alias("k"), F.coalesce(docs[text], F.lit("")).alias("t")).repartitionByRange(files, F.asc_nulls_last("k")).sortWithinPartitions(F.asc_nulls_last("k"), "t")
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, number, before = default_encoder(shared.value), 0, 0
        keys: list = []
        held: list[np.ndarray] = []
        sizes: list[int] = []

        def flush() -> pa.RecordBatch:
            nonlocal number, before, keys, held, sizes
            ids, starts = np.concatenate(held), np.concatenate([[0], np.cumsum(sizes)])
            row = pack(keys, ids, starts) | {"shard": number, "first_start": before}
            number, before, keys, held, sizes = number + 1, before + len(ids), [], [], []
            columns = {n: pa.array([row[n]], t) for n, t in _ARROW}
            return pa.RecordBatch.from_pydict({"shard": columns.pop("shard"), "first_start": columns.pop("first_start"), "keys": pa.array([row["keys"]], pa.list_(key_type)), **columns})

        for batch in batches:
            key_type = batch.schema.field(0).type
            own_keys, texts = (c.to_pylist() for c in batch.columns)
            for a, b in tv.chunked(texts):
                ids, at = encode(texts[a:b])
                n = np.diff(at)
                whole = np.full(len(ids) + b - a, END, np.uint32)  # an end id after each document
                whole[np.arange(len(ids)) + np.repeat(np.arange(b - a), n)] = ids
                held.append(whole)
                keys += own_keys[a:b]
                sizes += (n + 1).tolist()
                if sum(map(len, held)) >= shard:
                    yield flush()
        if keys:
            yield flush()

    stored = ordered.mapInArrow(run, _STORED.format(k=kind)).withColumn("part", F.spark_partition_id())
    stored.write.mode("errorifexists").parquet(path)


def read_store(spark: SparkSession, path: str, key: str = "doc_id") -> DataFrame:
    """(key, start, n_tokens, ids): every document's ids from the files, and the ids of all documents before it."""
    stored = spark.read.parquet(path)
    # one row for each file: few numbers, summed in one task
    # (the last four bytes of starts, of the lowest first: byte by byte, since reverse() takes binary for text)
    last = F.concat(*[F.hex(F.substring("starts", -i, 1)) for i in (1, 2, 3, 4)])
    totals = stored.groupBy("part").agg(F.sum(F.conv(last, 16, 10).cast("bigint")).alias("n"))
    before = totals.select("part", F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("part_start"))
    return stored.join(F.broadcast(before), "part")


def decoded(store: DataFrame, spark_key: str, make_rows: Callable[[np.ndarray, np.ndarray], dict[str, pa.Array]], schema: str) -> DataFrame:
    """(key, start, ...) with columns made of each shard's ids and document offsets."""
    names = ["part_start", "first_start", "keys", "starts", "base", "rules", "lengths", "symbols", "marks", "wide"]
    kind = store.schema["keys"].dataType.elementType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                row = {n: batch.column(j)[i].as_py() for j, n in enumerate(names)}
                one = Shard(row)
                ids = one.all_ids()
                start = pa.array(row["part_start"] + row["first_start"] + one.starts[:-1], pa.int64())
                yield pa.RecordBatch.from_pydict({"k": batch.column(2)[i].values, "start": start, **make_rows(ids, one.starts)})

    return store.select(*names).mapInArrow(run, f"k {kind}, start bigint, {schema}").withColumnRenamed("k", spark_key)


def with_ids(ids: np.ndarray, starts: np.ndarray) -> dict[str, pa.Array]:
    raw = ids.astype("<u4").tobytes()
    return {"n_tokens": pa.array(np.diff(starts), pa.int64()), "ids": pa.array([raw[4 * a : 4 * b] for a, b in zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True)], pa.binary())}


def with_checksums(ids: np.ndarray, starts: np.ndarray) -> dict[str, pa.Array]:
    raw = memoryview(ids.astype("<u4").tobytes())
    return {"n_tokens": pa.array(np.diff(starts), pa.int64()), "ids_crc32": pa.array([zlib.crc32(raw[4 * a : 4 * b]) for a, b in zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True)], pa.int64())}
