"""Benchmark decontamination by a prefix-filtered set join with exact windows.

Every item is cut into windows of ``WINDOW`` consecutive words (a shorter item is one
window). The words of a window are ordered by rarity, counted over the whole corpus; a
document can hold the window only where it holds its rarest word, so that word alone is
joined. At each such place the positional bound (the next rarest word at its distance), the
length bound (enough words before and after) and at last the whole window are verified;
the words of verified windows are hit.

Words are maximal runs of 0-9, a-z (A-Z lower-cased) and characters beyond ASCII. They are
compared by 64-bit hashes of their bytes (a digest for those of over 96 bytes).

An index of windows is a few arrays, at most ``INDEX_FACTOR`` bytes for each byte of text (at least
64 kB). Items are cut into blocks of at most ``BLOCK_BYTES`` of text, each with an index that is
broadcast; a task goes through the blocks one after the other for each slice of its
documents, with one index in memory at a time, so documents are read once for the counts and
once for the windows, however many items there are. An item longer than that is a block alone.

Edge cases: null and empty texts have no words and hit nothing; items without words or
without an id are skipped; repeated items count once; repeated rows give repeated results;
documents without an id are treated as all others; empty tables give an empty result or no
hits; columns other than key and text pass by.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tallysieve.llm import textvec as tv
from tallysieve.llm.arrow_rows import keep_rows, map_rows, texts_of

WINDOW = 10
BLOCK_BYTES = 8 << 20
#: Bound of an index's bytes for each byte of the items' texts (about 4 for prose, 25 for words of one letter), checked when it is built.
INDEX_FACTOR = 64
#: Candidates verified at once.
STEP = 1 << 20
_FOLD = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))
_BYTE = np.array([(c + 1) * 0xD6E8FEB86659FD93 % (1 << 64) for c in range(256)], np.uint64)
_BYTE ^= _BYTE >> np.uint64(29)


def words_of(text: str) -> list[bytes]:
    return text.encode().translate(_FOLD).split()


def word_hashes(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words of all texts, and how many words come before each text (one more than texts)."""
    parts = [_chunk_hashes(texts[a:b]) for a, b in tv.chunked(texts)]
    sizes = np.concatenate([np.zeros(1, np.int64), *(np.diff(at) for _, at in parts)])
    return np.concatenate([np.zeros(0, np.uint64), *(words for words, _ in parts)]), np.cumsum(sizes)


def _chunk_hashes(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    own = [t.encode().translate(_FOLD) for t in texts]
    joined = b" ".join([*own, b""])
    raw = np.frombuffer(joined, np.uint8)
    offsets = np.zeros(len(texts) + 1, np.int64)
    np.cumsum([len(x) + 1 for x in own], out=offsets[1:])
    inside = raw != 32
    change = np.flatnonzero(inside[1:] != inside[:-1]) + 1
    if len(raw) and inside[0]:
        change = np.concatenate([[0], change])
    starts, ends = change[::2], change[1::2]  # the last byte is a separator
    up, down = tv.power_arrays(len(raw) + 1)
    prefix = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum(_BYTE[raw] * up[: len(raw)], out=prefix[1:])
    out = (prefix[ends] - prefix[starts]) * down[starts]
    out = (out ^ out >> np.uint64(32)) * np.uint64(0xBF58476D1CE4E5B9)
    out ^= out >> np.uint64(29)
    for i in np.flatnonzero(ends - starts > tv.LONG_SPAN):
        out[i] = int.from_bytes(hashlib.blake2b(joined[starts[i] : ends[i]], digest_size=8).digest(), "little")
    return out, np.searchsorted(starts, offsets)


def _pair_key(word: np.ndarray, step: np.ndarray, mark: np.ndarray) -> np.ndarray:
    out = (word ^ step.astype(np.int64).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) * np.uint64(0x94D049BB133111EB) + mark
    out = (out ^ out >> np.uint64(31)) * np.uint64(0xBF58476D1CE4E5B9)
    return out ^ out >> np.uint64(30)


def _spans(at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First numbers and lengths of the runs of equal values in a sorted array."""
    first = np.flatnonzero(np.concatenate([np.ones(min(len(at), 1), bool), at[1:] != at[:-1]]))
    return first, np.diff(np.append(first, len(at)))


class WindowIndex:
    """Windows of some items, found by their rarest word and the place of the next rarest one."""

    def __init__(self, items: list[tuple[str, str]], counts: Callable[[np.ndarray], np.ndarray], width: int = WINDOW):
        self.width = width
        self.names = sorted({item for item, _ in items})
        number = {item: i for i, item in enumerate(self.names)}
        self.words, at = word_hashes([body for _, body in items])
        size = np.diff(at)
        # a window by its first word in all items' words, its length, and the item it stands in
        start = np.concatenate([np.arange(a, max(b - width, a) + 1) for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True) if b > a] or [np.zeros(0, np.int64)])
        count = np.where(size >= width, size - width + 1, size > 0)
        length = np.repeat(np.minimum(size, width), count)
        owner = np.repeat(np.array([number[item] for item, _ in items], np.int64), count)
        value = np.zeros(len(start), np.uint64)
        for k in range(width):  # the hash of a whole window, to find those that are the same
            own = np.flatnonzero(length > k)
            value[own] = _pair_key(value[own], np.full(len(own), k), self.words[start[own] + k])
        by = np.lexsort((owner, value))
        first, times = _spans(value[by])
        same = np.repeat(np.arange(len(first)), times)
        fresh = np.concatenate([np.ones(min(len(by), 1), bool), (same[1:] != same[:-1]) | (owner[by][1:] != owner[by][:-1])])
        self.owners = owner[by][fresh].astype(np.int32)
        self.owner_at = np.searchsorted(same[fresh], np.arange(len(first) + 1)).astype(np.int32)
        start, length = start[by][first], length[by][first]
        # the rarest word of each window and the next rarest; ties by hash, then by place
        seen = np.argsort(np.argsort(self.words, kind="stable"), kind="stable") + counts(self.words) * max(len(self.words), 1)
        rare, mark = np.zeros(len(start), np.int64), np.zeros(len(start), np.int64)
        for a in range(0, len(start), 1 << 16):
            place = start[a : a + (1 << 16), None] + np.arange(width)
            inside = np.arange(width) < length[a : a + (1 << 16), None]
            rank = np.where(inside, seen[np.minimum(place, len(seen) - 1)], np.iinfo(np.int64).max)
            rows = np.arange(len(rank))
            rare[a : a + (1 << 16)] = one = rank.argmin(axis=1)
            rank[rows, one] = np.iinfo(np.int64).max - 1
            mark[a : a + (1 << 16)] = np.where(length[a : a + (1 << 16)] > 1, rank.argmin(axis=1), one)
        word, step = self.words[start + rare], mark - rare
        key = _pair_key(word, step, self.words[start + mark])
        by = np.argsort(key, kind="stable")
        self.start, self.length, self.before, self.window = start[by].astype(np.int32), length[by].astype(np.int8), rare[by].astype(np.int8), by.astype(np.int32)
        first, times = _spans(key[by])
        self.keys, self.key_at = key[by][first], np.append(first, len(by)).astype(np.int32)
        by = np.lexsort((step, word))
        word, step = word[by], step[by]
        fresh = np.concatenate([np.ones(min(len(by), 1), bool), (word[1:] != word[:-1]) | (step[1:] != step[:-1])])
        word, self.steps = word[fresh], step[fresh].astype(np.int8)
        first, _ = _spans(word)
        self.rare, self.step_at = word[first], np.append(first, len(word)).astype(np.int32)
        bound = INDEX_FACTOR * max(1 << 10, sum(len(body.encode()) for _, body in items))
        if self.nbytes > bound:
            raise MemoryError(f"an index of {self.nbytes} bytes is above its bound of {bound}")

    @property
    def nbytes(self) -> int:
        return sum(x.nbytes for x in self.__dict__.values() if isinstance(x, np.ndarray)) + sum(len(x.encode()) for x in self.names)

    def hits(self, words: np.ndarray, at: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """Verified windows in texts of hashed words (``at`` as of ``word_hashes``): first words, lengths and window numbers."""
        if not len(self.rare) or not len(words):
            return
        slot = np.minimum(np.searchsorted(self.rare, words), len(self.rare) - 1)
        place = np.flatnonzero(self.rare[slot] == words)
        slot = slot[place]
        low = np.repeat(at[:-1], np.diff(at))[place]
        high = np.repeat(at[1:], np.diff(at))[place]
        # every distance at which some window with this word has its next rarest
        many = (self.step_at[slot + 1] - self.step_at[slot]).astype(np.int64)
        step, _ = tv.spread(self.steps, self.step_at[slot].astype(np.int64), many)
        place, low, high = (np.repeat(x, many) for x in (place, low, high))
        other = place + step
        inside = np.flatnonzero((other >= low) & (other < high))
        place, low, high, step, other = (x[inside] for x in (place, low, high, step, other))
        key = _pair_key(words[place], step, words[other])
        slot = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        found = np.flatnonzero(self.keys[slot] == key)
        place, low, high, slot = (x[found] for x in (place, low, high, slot))
        many = (self.key_at[slot + 1] - self.key_at[slot]).astype(np.int64)
        total = np.concatenate([[0], np.cumsum(many)])
        begin = 0
        while begin < len(many):  # so many candidates at a time that memory stays bounded
            end = max(begin + 1, int(np.searchsorted(total, total[begin] + STEP, "right")) - 1)
            own, count = slice(begin, end), many[begin:end]
            entry = np.repeat(self.key_at[slot[own]] - (np.cumsum(count) - count), count) + np.arange(int(count.sum()))
            first = np.repeat(place[own], count) - self.before[entry]
            length = self.length[entry]
            ok = np.flatnonzero((first >= np.repeat(low[own], count)) & (first + length <= np.repeat(high[own], count)))
            first, length, entry = first[ok], length[ok], entry[ok]
            for k in range(self.width):
                same = (length <= k) | (words[np.minimum(first + k, len(words) - 1)] == self.words[np.minimum(self.start[entry] + k, len(self.words) - 1)])
                first, length, entry = first[same], length[same], entry[same]
            yield first, length, self.window[entry]
            begin = end

    def items_of(self, window: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The items that hold each window, one after the other, and how many they are for each."""
        begin = self.owner_at[window].astype(np.int64)
        many = self.owner_at[window + 1] - begin
        return tv.spread(self.owners, begin, many)[0], many


def _value(shared: Broadcast) -> WindowIndex:
    """A broadcast index, read anew and not kept by the process, so that one at a time is in memory."""
    held = shared.value
    if getattr(shared, "_path", None):
        shared.__dict__.pop("_value", None)  # the next look reads the task's copy on disk again
    return held


class Contamination:
    """Finds the windows of all blocks in texts."""

    def __init__(self, blocks: list[Broadcast]):
        self.blocks = blocks

    def __call__(self, texts: list[str]) -> tuple[np.ndarray, list[list[tuple[int, int]]], list[list[str]]]:
        """For each text the number of words, the hit ranges of words (disjoint, end exclusive) and the items found."""
        words, at = word_hashes(texts)
        change = np.zeros(len(words) + 1, np.int64)
        owner = np.repeat(np.arange(len(texts)), np.diff(at))
        items: list[set[str]] = [set() for _ in texts]
        for shared in self.blocks:
            index = _value(shared) if len(self.blocks) > 1 else shared.value
            for first, length, window in index.hits(words, at):
                change += np.bincount(first, minlength=len(change)) - np.bincount(first + length, minlength=len(change))
                pair = tv.distinct(owner[first] * np.int64(len(index.owner_at)) + window)
                text, window = pair // len(index.owner_at), pair % len(index.owner_at)
                names, many = index.items_of(window)
                for i, name in zip(np.repeat(text, many).tolist(), names.tolist(), strict=True):
                    items[i].add(index.names[name])
        hit = np.cumsum(change)[:-1] > 0
        spans: list[list[tuple[int, int]]] = [[] for _ in texts]
        edge = hit.copy()
        edge[1:] &= ~hit[:-1] | (owner[1:] != owner[:-1])
        stop = hit.copy()
        stop[:-1] &= ~hit[1:] | (owner[1:] != owner[:-1])
        for a, b in zip(np.flatnonzero(edge).tolist(), np.flatnonzero(stop).tolist(), strict=True):
            i = owner[a]
            spans[i].append((int(a - at[i]), int(b + 1 - at[i])))
        return np.diff(at), spans, [sorted(x) for x in items]


def word_counts(docs: DataFrame, vocabulary: np.ndarray, text: str = "text") -> Callable[[np.ndarray], np.ndarray]:
    """How often words occur in all documents, for a sorted array of the hashes of those to be counted."""
    shared = docs.sparkSession.sparkContext.broadcast(vocabulary)

    def make():
        wanted = shared.value

        def work(texts):
            total = np.zeros(len(wanted), np.int64)
            if len(wanted):
                words, _ = word_hashes(texts_of(texts))
                slot = np.minimum(np.searchsorted(wanted, words), len(wanted) - 1)
                total += np.bincount(slot[wanted[slot] == words], minlength=len(wanted))
            used = np.flatnonzero(total)
            return {"word": pa.array(wanted[used].view(np.int64)), "n": pa.array(total[used])}

        return work

    found = map_rows(docs, [text], make, "word bigint, n bigint").groupBy("word").agg(F.sum("n").alias("n")).toArrow()
    word, n = found["word"].to_numpy().view(np.uint64), found["n"].to_numpy()
    by = np.argsort(word)
    word, n = word[by], n[by]

    def counts(words: np.ndarray) -> np.ndarray:
        if not len(word):
            return np.zeros(len(words), np.int64)
        slot = np.minimum(np.searchsorted(word, words), len(word) - 1)
        return np.where(word[slot] == words, n[slot], 0)

    return counts


def window_blocks(docs: DataFrame, items: DataFrame, text: str = "text", item_key: str = "item_id", item_text: str = "text", width: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> Contamination:
    """The indices of all items, broadcast block by block; the driver holds one block at a time."""
    usable = items.select(items[item_key].cast("string").alias("item"), items[item_text].alias("body")).where("item IS NOT NULL AND body IS NOT NULL").distinct()
    size = usable.agg(F.coalesce(F.sum(F.octet_length("body")), F.lit(0)).alias("n")).first().n
    many = -(-2 * size // block_bytes)  # about half full, so that blocks dealt by a hash keep the bound

    def blocks() -> Iterator[list[tuple[str, str]]]:
        for b in range(max(1, many)):
            own, held = [], 0
            rows = usable.where(F.pmod(F.xxhash64("item", "body"), F.lit(many)) == b) if many > 1 else usable
            for r in rows.collect():
                if own and held + len(r.body.encode()) > block_bytes:
                    yield own
                    own, held = [], 0
                own.append((r.item, r.body))
                held += len(r.body.encode())
            if own:
                yield own

    vocabulary = np.zeros(0, np.uint64)
    for own in blocks():
        vocabulary = tv.distinct(np.concatenate([vocabulary, word_hashes([body for _, body in own])[0]]))
    counts = word_counts(docs, vocabulary, text)
    context = docs.sparkSession.sparkContext
    return Contamination([context.broadcast(WindowIndex(own, counts, width)) for own in blocks()])


_HITS = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))


def contamination(docs: DataFrame, items: DataFrame, text: str = "text", key: str = "doc_id", item_key: str = "item_id", item_text: str = "text", width: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """(key, n_words, spans, items): of each row the hit word ranges (disjoint, end exclusive) and the items found."""
    find = window_blocks(docs, items, text, item_key, item_text, width, block_bytes)

    def make():
        def work(keys, texts):
            count, spans, names = find(texts_of(texts))
            return {
                "k": pa.array(keys), "n_words": pa.array(count, pa.int64()), "items": pa.array(names, pa.list_(pa.string())),
                "spans": pa.array([[{"start": s, "end": e} for s, e in own] for own in spans], _HITS),
            }

        return work

    schema = f"k {docs.schema[key].dataType.simpleString()}, n_words bigint, items array<string>, spans array<struct<start:bigint,end:bigint>>"
    return map_rows(docs, [key, text], make, schema).withColumnRenamed("k", key)


def contamination_digest(found: DataFrame, key: str = "doc_id") -> DataFrame:
    hit = F.aggregate("spans", F.lit(0).cast("bigint"), lambda s, x: s + x.end - x.start)
    return found.select(key, "n_words", hit.alias("n_hit"), F.size("items").cast("bigint").alias("n_items"), F.sha2(F.array_join(F.array_sort("items"), ","), 256).alias("items_sha256"), (hit > 0).alias("contaminated"))


def cleaned(docs: DataFrame, items: DataFrame, text: str = "text", item_key: str = "item_id", item_text: str = "text", width: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """The documents without any hit, decided row by row where they are."""
    find = window_blocks(docs, items, text, item_key, item_text, width, block_bytes)
    return keep_rows(docs, text, lambda: lambda texts: [not own for own in find(texts_of(texts))[1]])


def item_digest(ids: list[str]) -> str:
    return hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest()


#: The same by joining all windows of each length; for small tables.
ORACLE = r"""
WITH it AS (
  SELECT item_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark
), iw AS (
  SELECT DISTINCT item_id, least(len(w), 10) AS l, array_to_string(w[p:p + least(len(w), 10) - 1], ' ') AS g
  FROM it, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS u(p) WHERE len(w) > 0
), lens AS (SELECT DISTINCT l FROM iw), d AS (
  SELECT doc_id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'), []) AS w FROM documents
), dg AS (
  SELECT doc_id, p, l, array_to_string(w[p:p + l - 1], ' ') AS g FROM d, lens, unnest(range(1, len(w) - l + 2)) AS u(p)
), hit AS (SELECT doc_id, p, dg.l, item_id FROM dg JOIN iw ON dg.l = iw.l AND dg.g = iw.g),
pos AS (SELECT doc_id, count(DISTINCT q) AS n FROM (SELECT doc_id, unnest(range(p, p + l)) AS q FROM hit) GROUP BY doc_id),
its AS (SELECT doc_id, count(*) AS n, sha256(string_agg(i, ',' ORDER BY i)) AS s FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS i FROM hit) GROUP BY doc_id)
SELECT d.doc_id, len(d.w)::BIGINT AS n_words, coalesce(pos.n, 0)::BIGINT AS n_hit, coalesce(its.n, 0)::BIGINT AS n_items,
       coalesce(its.s, sha256('')) AS items_sha256, coalesce(pos.n, 0) > 0 AS contaminated
FROM d LEFT JOIN pos USING (doc_id) LEFT JOIN its USING (doc_id)
"""
