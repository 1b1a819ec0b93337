"""Byte-level BPE encoding and decoding with a two-tier look-up.

Tier 1: a minimal perfect hash over the vocabulary resolves, for all pre-tokens of a
chunk at once, those that are whole entries. Tier 2: each other distinct pre-token is
merged once by a heap of candidate pairs over linked bytes and remembered in a bounded
memo. Decoding gathers the entries' bytes. Both tiers know a pre-token by a 64-bit hash of its
code points (a digest for those of over 96), so two of them with equal hashes, a chance of
2^-64 for a pair, would get the same ids.

Edge cases: null and empty texts have no ids and decode to nothing; a text longer than a
chunk is a chunk alone; repeated rows give repeated results; an empty table gives an empty
result; other columns are not read.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Callable
from heapq import heapify, heappop, heappush
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from tallysieve.llm import textvec as tv
from tallysieve.llm.arrow_rows import map_rows, texts_of

#: Distinct pre-tokens remembered in a task before the memo starts anew.
MEMO = 600_000


def read_ranks(data: bytes) -> dict[bytes, int]:
    """Ranks from the lines "base64 rank" of a rank file."""
    return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, data.splitlines())}


def merge_bytes(word: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Merge the lowest-ranked neighbouring pair, leftmost first, until none is in the vocabulary."""
    n, get = len(word), ranks.get
    end, left = list(range(1, n + 1)), list(range(-1, n - 1))
    wide = n.bit_length()  # a candidate is one integer: rank, start, stop
    mask, heap = (1 << wide) - 1, []
    for i in range(n - 1):
        rank = get(word[i : i + 2])
        if rank is not None:
            heap.append((rank << wide | i) << wide | i + 2)
    heapify(heap)
    while heap:
        key = heappop(heap)
        stop, i = key & mask, key >> wide & mask
        j = end[i]
        if not j or j >= n or end[j] != stop:
            continue  # one of the two has been merged since
        end[i], end[j] = stop, 0
        if stop < n:
            left[stop] = i
            rank = get(word[i : end[stop]])
            if rank is not None:
                heappush(heap, (rank << wide | i) << wide | end[stop])
        if i:
            k = left[i]
            rank = get(word[k:stop])
            if rank is not None:
                heappush(heap, (rank << wide | k) << wide | stop)
    ids, i = [], 0
    while i < n:
        ids.append(ranks[word[i : end[i]]])
        i = end[i]
    return ids


class PerfectHash:
    """Minimal perfect hash of distinct 64-bit keys to 0..n-1: keys fall into small buckets,
    and each bucket stores the displacement (or, for a single key, the slot) that seats it."""

    def __init__(self, keys: np.ndarray):
        self.n = n = len(keys)
        self.buckets = max(1, n // 3)
        bucket = self._bucket(keys)
        self.shift = np.zeros(self.buckets, np.int64)
        self.keys = np.zeros(n, np.uint64)
        self.order = np.zeros(n, np.int64)
        by = np.argsort(bucket, kind="stable")
        bounds = np.searchsorted(bucket[by], np.arange(self.buckets + 1))
        sizes = np.diff(bounds)
        free = np.ones(n, bool)
        tries = np.arange(512, dtype=np.uint64)
        slots_left = None
        for b in np.argsort(-sizes, kind="stable"):
            if not sizes[b]:
                break
            own = by[bounds[b] : bounds[b + 1]]
            if len(own) == 1:
                slots_left = list(np.flatnonzero(free)) if slots_left is None else slots_left
                seats = np.array([slots_left.pop()])
                self.shift[b] = -1 - seats[0]
            else:
                base = 0
                while True:
                    seat = self._seat(keys[own, None], tries + np.uint64(base))
                    ok = free[seat].all(axis=0)
                    ordered = np.sort(seat, axis=0)
                    ok &= (ordered[1:] != ordered[:-1]).all(axis=0)
                    if ok.any():
                        pick = int(np.argmax(ok))
                        break
                    base += len(tries)
                seats = seat[:, pick]
                self.shift[b] = base + pick
            free[seats] = False
            self.keys[seats], self.order[seats] = keys[own], own

    def _bucket(self, keys: np.ndarray) -> np.ndarray:
        mixed = keys * np.uint64(0xBF58476D1CE4E5B9)
        return ((mixed ^ mixed >> np.uint64(32)) % np.uint64(self.buckets)).astype(np.int64)

    def _seat(self, keys: np.ndarray, shift: np.ndarray) -> np.ndarray:
        mixed = (keys ^ shift * np.uint64(0x9E6C63D0876A9A35)) * np.uint64(0x94D049BB133111EB)
        mixed ^= mixed >> np.uint64(29)
        return (mixed * np.uint64(0xD6E8FEB86659FD93) >> np.uint64(16)).astype(np.int64) % self.n

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Index of each key in the array given first, or -1."""
        if not self.n:
            return np.full(len(keys), -1, np.int64)
        shift = self.shift[self._bucket(keys)]
        slot = np.where(shift < 0, -1 - shift, self._seat(keys, shift.astype(np.uint64)))
        return np.where(self.keys[slot] == keys, self.order[slot], -1)


class BpeCodec:
    """Encoder and decoder of one rank vocabulary; one broadcast serves all tasks."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks, self._memo = ranks, None
        size = max(ranks.values(), default=-1) + 1
        entries = [b""] * size
        for token, rank in ranks.items():
            entries[rank] = token
        self.bytes_at = np.zeros(size + 1, np.int64)
        np.cumsum([len(e) for e in entries], out=self.bytes_at[1:])
        self.bytes_pool = np.frombuffer(b"".join(entries), np.uint8)
        whole = []
        for rank, token in enumerate(entries):
            try:
                whole.append((token.decode(), rank))
            except UnicodeDecodeError:
                pass  # no whole pre-token has these bytes
        whole = [(text, rank) for text, rank in whole if text]
        joined, cp, offsets = tv.codepoints([text for text, _ in whole])
        self.whole_rank = np.array([rank for _, rank in whole], np.int64)
        self.table = PerfectHash(tv.span_hashes(joined, cp, offsets[:-1], offsets[1:]))

    def encoder(self) -> TokenMemo:
        """A function from texts to (ids of all, offsets of each text's ids). Its memo stays with
        this process's copy of the codec, from task to task, and is not sent along."""
        if self._memo is None:
            self._memo = TokenMemo(lambda words: [merge_bytes(w.encode(), self.ranks) for w in words], self.table, self.whole_rank)
        return self._memo

    def __getstate__(self) -> dict:
        return self.__dict__ | {"_memo": None}

    def decode(self, ids: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Bytes of all ids, and the offsets of each text's bytes."""
        ids = ids.astype(np.int64)
        begin = self.bytes_at[ids]
        out, where = tv.spread(self.bytes_pool, begin, self.bytes_at[ids + 1] - begin)
        return out, where[offsets]


class TokenMemo:
    """Encodes chunks of texts: vocabulary hits by the perfect hash (if any), other distinct
    pre-tokens once by ``slow`` and then from the memo, a table of span hashes."""

    def __init__(self, slow: Callable[[list[str]], list[list[int]]], table: PerfectHash | None = None, table_ids: np.ndarray | None = None, limit: int = MEMO):
        self.slow, self.table, self.limit = slow, table, limit
        self.fixed = table_ids.astype(np.uint32) if table_ids is not None else np.zeros(0, np.uint32)
        self.clear()

    def clear(self) -> None:
        self.known = tv.SpanTable()
        # ids of the table's entries, then of the remembered pre-tokens; where each of these begins (one more than pre-tokens)
        self.pool, self.used = np.concatenate([self.fixed, np.zeros(1 << 16, np.uint32)]), len(self.fixed)
        self.at = np.full(1 << 14, len(self.fixed), np.int64)

    def slices(self, chunk: tv.Chunk) -> tuple[np.ndarray, np.ndarray]:
        """For each pre-token of a chunk, where its ids begin in the pool and how many they are."""
        if self.table:
            begin = self.table.find(chunk.hashes)
            missed = np.flatnonzero(begin < 0)
            hashes = chunk.hashes[missed]
        else:
            begin, missed, hashes = np.empty(len(chunk.hashes), np.int64), slice(None), chunk.hashes
        place = self.known.find(hashes)
        new = np.flatnonzero(place < 0)
        if len(new):
            distinct, first, inverse = np.unique(hashes[new], return_index=True, return_inverse=True)
            if self.known.count and self.known.count + len(distinct) > self.limit:
                self.clear()
                return self.slices(chunk)
            spans = np.arange(len(chunk.hashes))[missed][new[first]]
            place[new] = self._remember(distinct, [chunk.joined[s:e] for s, e in zip(chunk.starts[spans].tolist(), chunk.ends[spans].tolist(), strict=True)])[inverse]
        length = np.ones(len(begin), np.int64)
        begin[missed] = self.at[place]
        length[missed] = self.at[place + 1] - self.at[place]
        return begin, length

    def _remember(self, hashes: np.ndarray, words: list[str]) -> np.ndarray:
        lists = self.slow(words)
        size = np.fromiter(map(len, lists), np.int64, len(lists))
        flat = np.fromiter(chain.from_iterable(lists), np.uint32, int(size.sum()))
        number, old = np.arange(self.known.count, self.known.count + len(lists)), self.known.count
        self.known.add(hashes, number)
        if self.used + len(flat) > len(self.pool):
            self.pool = np.concatenate([self.pool[: self.used], np.zeros(self.used + 2 * len(flat), np.uint32)])
        if old + len(lists) + 1 > len(self.at):
            self.at = np.concatenate([self.at[: old + 1], np.zeros(old + 2 * len(lists), np.int64)])
        self.pool[self.used : self.used + len(flat)] = flat
        self.at[old + 1 : old + 1 + len(lists)] = self.used + np.cumsum(size)
        self.used += len(flat)
        return number

    def encode(self, chunk: tv.Chunk) -> tuple[np.ndarray, np.ndarray]:
        begin, length = self.slices(chunk)  # may renew the pool
        ids, where = tv.spread(self.pool, begin, length)
        return ids, where[chunk.first]

    def counts(self, chunk: tv.Chunk) -> np.ndarray:
        """Ids of each text, without making them."""
        total = np.concatenate([[0], np.cumsum(self.slices(chunk)[1])])
        return np.diff(total[chunk.first])

    def __call__(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts, and the offsets of each text's ids."""
        return self.encode(tv.Chunk(texts))


def codec_from_file(path: str) -> BpeCodec:
    with open(path, "rb") as f:
        return BpeCodec(read_ranks(f.read()))


def encode_frame(df: DataFrame, codec: BpeCodec, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(key, ids): ids as little-endian unsigned 32-bit integers in one binary value a row."""
    shared = df.sparkSession.sparkContext.broadcast(codec)

    def make():
        encode = shared.value.encoder()

        def work(keys, texts):
            texts, out = texts_of(texts), []
            for a, b in tv.chunked(texts):
                ids, at = encode(texts[a:b])
                out += [ids[s:e].tobytes() for s, e in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
            return {"k": pa.array(keys), "ids": pa.array(out, pa.binary())}

        return work

    return _renamed(map_rows(df, [key, text], make, f"k {df.schema[key].dataType.simpleString()}, ids binary"), key)


def decode_frame(df: DataFrame, codec: BpeCodec, ids: str = "ids", key: str = "doc_id") -> DataFrame:
    """(key, bytes): what the ids of each row decode to."""
    shared = df.sparkSession.sparkContext.broadcast(codec)

    def make():
        def work(keys, values):
            out = []
            for v in values:
                one = np.frombuffer(v or b"", "<u4")
                out.append(shared.value.decode(one, np.array([0, len(one)]))[0].tobytes())
            return {"k": pa.array(keys), "bytes": pa.array(out, pa.binary())}

        return work

    return _renamed(map_rows(df, [key, ids], make, f"k {df.schema[key].dataType.simpleString()}, bytes binary"), key)


def roundtrip_frame(df: DataFrame, codec: BpeCodec, text: str = "text", key: str = "doc_id") -> DataFrame:
    """Encode and decode in one pass: (key, n_tokens, ids_sha256, decoded_sha256) of every row."""
    shared = df.sparkSession.sparkContext.broadcast(codec)

    def make():
        encode = shared.value.encoder()

        def work(keys, texts):
            texts, count, ids_sha, text_sha = texts_of(texts), [], [], []
            for a, b in tv.chunked(texts):
                ids, at = encode(texts[a:b])
                raw, raw_at = shared.value.decode(ids, at)
                for i in range(b - a):
                    count.append(int(at[i + 1] - at[i]))
                    ids_sha.append(hashlib.sha256(ids[at[i] : at[i + 1]].astype("<u4", copy=False)).hexdigest())
                    text_sha.append(hashlib.sha256(raw[raw_at[i] : raw_at[i + 1]]).hexdigest())
            return {"k": pa.array(keys), "n_tokens": pa.array(count, pa.int64()), "ids_sha256": pa.array(ids_sha, pa.string()), "decoded_sha256": pa.array(text_sha, pa.string())}

        return work

    schema = f"k {df.schema[key].dataType.simpleString()}, n_tokens bigint, ids_sha256 string, decoded_sha256 string"
    return _renamed(map_rows(df, [key, text], make, schema), key)


def _renamed(df: DataFrame, key: str) -> DataFrame:
    return df.withColumnRenamed("k", key)
