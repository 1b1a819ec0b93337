"""N-gram Jaccard join as a blocked sparse matrix product.

Rows of the incidence matrix are documents, columns are word shingles. Two documents link
when 100 * |A and B| >= percent * |A or B|: near duplicates are five-word shingles at 80 by
default; the query of exact contract passes three words and 90. The product of the matrix with its
transpose is made block by block and only where size-derived bounds allow a link (p is
percent / 100):

1. Rows with equal shingle sets are one row of the matrix, however many copies there are.
2. In any order of the columns, two linked sets of n or fewer shingles share at least
   min(SHARED, ceil(p n)) of the first n - ceil(p n) + SHARED columns of each. Only these
   are multiplied first. Columns are ordered by a hash, the most common ones last by their
   counts over all rows, so the chosen ones are rare. The order affects the work, never the links.
3. Columns that hold the same rows are one block. Blocks of few rows are multiplied whole,
   their overlaps accumulated, and pairs below the bound of step 2 discarded, less what the
   lighter row has in large blocks. Rows with as much in large blocks as a link needs may link
   without a small one; those joined by large blocks are a group: all are compared with the group's central row, and those that
   do not link to it with the rows of the group that they can link to, by products of tiles
   that accumulate the overlaps. Two rows can link only if their sizes and their distances
   from the central row (Jaccard distance obeys the triangle inequality) differ by no more
   than the threshold allows; rows are dealt to cells by both, and only cells beside each
   other meet.
4. Overlaps of the surviving pairs whose sizes differ by no more than the threshold allows
   are counted over all columns, exactly.

Components come from repeated neighbour minima over the links, in the cluster.

A key names one text: rows that repeat a key repeat its text.

What stays dear: very many rows of about one size that share most of their rarest columns
with each other and yet link to none meet each other in their cells.

Edge cases: null and empty texts have no shingles and link with nothing; rows without a key
link with nothing and have no component; fewer words than a
shingle form one shingle; equal rows are copies and share a component; an empty table gives
an empty result; other columns are not read.
"""

from __future__ import annotations

import hashlib
import math
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tallysieve.llm import textvec as tv
from tallysieve.llm.arrow_rows import map_rows, release_memory, texts_of
from tallysieve.llm.tables import Scratch, few

#: A block of at most so many rows is multiplied whole: at most 2,016 pairs for 64 postings.
WHOLE_BLOCK = 64
#: Near duplicates, unless a caller says otherwise: words of a shingle, and percent of the union that two sets share.
WIDTH, PERCENT = 5, 80
#: Overlap that a pair must reach within the necessary columns.
SHARED = 6
#: Rows of a tile, and columns of its rows together: what a worker holds of each side of a product, about.
TILE, TILE_COLUMNS = 256, 1 << 20
#: A group's rows meet its central row in so many places at most, one for each ``TILE`` of them.
SALTS = 32
#: Rows of a common column, and how many of the most common ones the order knows; they only set the order.
COMMON, COMMON_MOST = 8, 1 << 21


def shingle_sets(texts: list[str], width: int) -> list[np.ndarray]:
    """Sorted distinct 64-bit hashes of the word shingles of each text.

    Words are runs without ASCII white space, with A-Z lower-cased.
    """
    joined, cp, offsets = tv.codepoints(texts)
    n = len(cp)
    if not n:
        return [np.zeros(0, np.uint64) for _ in texts]
    upper = (cp >= 65) & (cp <= 90)
    cp = cp + upper.astype(np.uint32) * np.uint32(32)
    inside = ~((cp == 32) | (cp >= 9) & (cp <= 13))
    first = np.zeros(n + 1, bool)
    first[offsets] = True
    begins = inside.copy()
    begins[1:] &= ~inside[:-1] | first[1:n]
    ends = np.zeros(n, bool)
    ends[:-1] = inside[:-1] & (~inside[1:] | first[1:n])
    ends[-1] = inside[-1]
    starts, stops = np.flatnonzero(begins), np.flatnonzero(ends) + 1
    if upper.any() and (stops - starts > tv.LONG_SPAN).any():
        joined = cp.astype("<u4").tobytes().decode("utf-32-le")  # long words are hashed as text
    words = tv.span_hashes(joined, cp, starts, stops)
    bounds = np.searchsorted(starts, offsets)
    mixed = _mix(words)
    rolling = mixed.copy()
    for k in range(1, width):
        whole = max(len(mixed) - k, 0)
        rolling[:whole] = _mix(rolling[:whole] * np.uint64(0x9E3779B97F4A7C15) + mixed[k:])
    out = []
    for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
        if b - a >= width:
            out.append(tv.distinct(rolling[a : b - width + 1]))
        elif b > a:
            value = np.uint64(b - a)
            for w in mixed[a:b]:
                value = _mix(np.array([value]) * np.uint64(0xD6E8FEB86659FD93) + w)[0]
            out.append(np.array([value], np.uint64))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ x >> np.uint64(32)) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ x >> np.uint64(29)


def necessary(n: int, percent: int) -> int:
    """How many first columns of a set of n must hold the first ``SHARED`` overlaps with every partner."""
    return min(n, n - -(-n * percent // 100) + SHARED)


def _counted_columns(docs: DataFrame, width: int, text: str, bits: int) -> DataFrame:
    """(key, level) of the shingles that ``COMMON`` or more rows hold: the first 32 + bits bits of the hash, and 16 times
    the logarithm of the exact count. Hashes travel packed, in 2^bits ranges, four bytes each."""
    ranges = np.arange((1 << bits) + 1, dtype=np.uint64) << np.uint64(32)

    def make():
        def work(texts):
            texts = texts_of(texts)
            found = np.concatenate([s for a, b in tv.chunked(texts) for s in shingle_sets(texts[a:b], width)])
            keys = np.sort(found >> np.uint64(32 - bits))
            at = np.searchsorted(keys, ranges)
            some = np.flatnonzero(at[1:] > at[:-1])
            offsets = (np.append(at[some], len(keys)) * 4).astype(np.int32)
            packed = pa.Array.from_buffers(pa.binary(), len(some), [None, pa.py_buffer(offsets), pa.py_buffer(keys.astype(np.uint32))])
            return {"part": pa.array(some, pa.int32()), "packed": packed}

        return work

    def count(batches):
        found: dict[int, list[np.ndarray]] = {}
        for batch in batches:
            for part, packed in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                found.setdefault(part, []).append(np.frombuffer(packed, np.uint32))
        for part in list(found):
            values = np.sort(np.concatenate(found.pop(part)))
            first = np.flatnonzero(np.append(True, values[1:] != values[:-1]))
            n = np.diff(np.append(first, len(values)))
            often = n >= COMMON
            key = values[first[often]].astype(np.int64) | np.int64(part << 32)
            yield pa.RecordBatch.from_pydict({"key": pa.array(key), "level": pa.array((16 * np.log2(n[often])).astype(np.int16))})
        release_memory()

    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return map_rows(docs, [text], make, "part int, packed binary").repartition(parts, "part").mapInArrow(count, "key bigint, level smallint")


def common_columns(docs: DataFrame, width: int, text: str, scratch: Scratch) -> tuple[np.ndarray, np.ndarray, int]:
    """Keys (sorted) and levels of the most common shingles, at most ``COMMON_MOST``, and by how many bits a hash is
    shifted to be a key. All shingles are counted over all rows: counts within batches miss those that become common
    only in a large table, and these would make large blocks of rows that have little else in common."""
    bits = min(16, (2 * int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))).bit_length())
    counted = scratch.held(_counted_columns(docs, width, text, bits))
    least, room = 1 << 14, COMMON_MOST
    for level, n in sorted(counted.groupBy("level").count().collect(), reverse=True):
        room -= n
        if room < 0:
            break
        least = level
    packed = counted.where(F.col("level") >= least).toArrow()
    scratch.drop(counted)
    key, level = packed["key"].to_numpy().view(np.uint64), packed["level"].to_numpy()
    by = np.argsort(key)
    return key[by], level[by], 32 - bits


def _rows(docs: DataFrame, width: int, percent: int, text: str, key: str, scratch: Scratch) -> DataFrame:
    """(k, n, sig, columns): set size, a digest of the set, and the necessary columns as their order has them."""
    shared = docs.sparkSession.sparkContext.broadcast(common_columns(docs, width, text, scratch))
    scratch.drop()  # the exchange of the counts, which nothing names any more

    def make():
        common, level, shift = shared.value

        def chosen(columns: np.ndarray) -> np.ndarray:
            need = necessary(len(columns), percent)
            if not need or not len(common):
                return columns[:need]
            keys = columns >> np.uint64(shift)
            at = np.minimum(np.searchsorted(common, keys), len(common) - 1)
            weight = np.where(common[at] == keys, level[at], 0)
            if not weight[:need].any():
                return columns[:need]
            return columns[np.argsort(weight, kind="stable")[:need]]

        def work(keys, texts):
            texts, size, sig, columns = texts_of(texts), [], [], []
            for a, b in tv.chunked(texts):
                for s in shingle_sets(texts[a:b], width):
                    size.append(len(s))
                    sig.append(hashlib.blake2b(s, digest_size=16).digest() if len(s) else None)
                    columns.append(chosen(s).view(np.int64))
            flat = np.concatenate(columns) if columns else np.zeros(0, np.int64)
            at = np.zeros(len(columns) + 1, np.int32)
            np.cumsum([len(c) for c in columns], out=at[1:])
            return {"k": pa.array(keys), "n": pa.array(size, pa.int32()), "sig": pa.array(sig, pa.binary()), "columns": pa.ListArray.from_arrays(pa.array(at), pa.array(flat))}

        return work

    return map_rows(docs, [key, text], make, f"k {docs.schema[key].dataType.simpleString()}, n int, sig binary, columns array<bigint>")


def _sets_of(docs: DataFrame, wanted: DataFrame, width: int, text: str, key: str) -> DataFrame:
    """(rep, columns) of the wanted rows, from their texts again: cheaper than to carry all sets along."""
    chosen = docs.select(docs[key].alias("rep"), docs[text].alias("body")).join(wanted, "rep", "left_semi").dropDuplicates(["rep"])

    def make():
        def work(keys, texts):
            texts, out = texts_of(texts), []
            for a, b in tv.chunked(texts):
                out += [s.view(np.int64) for s in shingle_sets(texts[a:b], width)]
            at = np.zeros(len(out) + 1, np.int32)
            np.cumsum([len(s) for s in out], out=at[1:])
            return {"rep": pa.array(keys), "columns": pa.ListArray.from_arrays(pa.array(at), pa.array(np.concatenate(out)))}

        return work

    return map_rows(chosen, ["rep", "body"], make, f"rep {docs.schema[key].dataType.simpleString()}, columns array<bigint>")


def _linked(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Those of the pairs (a, b) that link; overlaps are exact over all columns."""
    left = sets.select(F.col("rep").alias("a"), F.col("columns").alias("ca"))
    right = sets.select(F.col("rep").alias("b"), F.col("columns").alias("cb"))
    both = F.size(F.array_intersect("ca", "cb")).cast("bigint")
    counted = pairs.select("a", "b").join(right, "b").join(left, "a").select("a", "b", both.alias("inter"), (F.size("ca") + F.size("cb")).cast("bigint").alias("total"))
    return counted.where(100 * F.col("inter") >= percent * (F.col("total") - F.col("inter"))).select("a", "b")


def _size_bound(na: Column, nb: Column, percent: int) -> Column:
    return (100 * F.least(na, nb) >= percent * F.greatest(na, nb))


def _nearer(edges: DataFrame) -> DataFrame:
    """One round: edges (u > v) to least nodes, with the same components."""
    both = edges.select("u", "v").union(edges.select("v", "u"))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).union(least.where("m < u").select("u", "m")).where("u != v").distinct()
    down = large.groupBy("u").agg(F.min("v").alias("m"))
    small = large.join(down, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").union(down.select("u", F.col("m").alias("v"))).distinct()
    return small.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))


def components(links: DataFrame, scratch: Scratch, most_rounds: int = 60) -> DataFrame:
    """(node, comp) for the nodes of links (a, b): comp is the least node reachable.

    Alternates two steps that keep components: every node hands its larger neighbours to its
    least one, then its smaller ones. Each step keeps only edges to least nodes, so long paths
    shorten by about half, and no task needs a node's whole neighbourhood at once. Every
    round is written, which ends the lineage.
    """
    edges = scratch.written(few(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u != v").distinct()), "edges")
    for _ in range(most_rounds):
        after = scratch.written(few(_nearer(edges)), "edges")
        scratch.drop(edges)
        edges = after
        # done when every node has one edge, and that leads to a node without one of its own
        if not (edges.groupBy("u").agg(F.count("*").alias("n")).where("n > 1").limit(1).count() or edges.join(edges.select(F.col("u").alias("v")), "v", "left_semi").limit(1).count()):
            return edges.select(F.col("u").alias("node"), F.col("v").alias("comp")).union(edges.select("v", "v").distinct())
    raise RuntimeError("components did not settle")


def _tiles(of: Column) -> Column:
    """Tiles for those of a cell's rows: of so many rows, or of so many columns, each."""
    return F.ceil(F.greatest(F.count_if(of) / TILE, F.sum(F.when(of, F.col("n")).otherwise(0)) / TILE_COLUMNS)).cast("int")


def _large_blocks(large: DataFrame, sets: DataFrame, percent: int, scratch: Scratch) -> list[DataFrame]:
    """Links among rows that share a large block, as edges with the same components.

    Rows joined by large blocks are a group. Its center, the row in most of its blocks, is
    compared with all. Rows that link to the center need no comparison with each other: they
    are one component already. The others are compared with the group's rows in the cells
    beside their own, as products of tiles of about ``TILE`` rows each.
    """
    if large.limit(1).count() == 0:
        return []
    first = large.groupBy("block").agg(F.min("rep").alias("a"))
    group = components(large.join(first, "block").select("a", F.col("rep").alias("b")), scratch)
    held = scratch.written(few(large.groupBy("rep").agg(F.sum("w").alias("w"), F.first("n").alias("n")).join(group.select(F.col("node").alias("rep"), F.col("comp").alias("group")), "rep")), "groups")
    center = held.groupBy("group").agg(F.max(F.struct("w", F.xxhash64("rep").alias("by"), "rep")).alias("t"), F.count("*").alias("m"))
    center = center.select("group", F.col("t.rep").alias("center"), F.least(F.lit(SALTS), F.ceil(F.col("m") / TILE)).cast("int").alias("salts"))
    # the sets of the groups' rows alone go through the exchanges below
    sets = scratch.held(sets.join(held.select("rep"), "rep", "left_semi"))
    # a group may be a large share of all rows: each of its salts meets a copy of the center
    salt = lambda n: F.pmod(F.xxhash64("rep"), n).cast("int")
    copies = center.select("group", "center", "salts", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    star = held.withColumn("salt", salt(F.lit(SALTS))).join(copies, ["group", "salt"]).select("group", "rep", "n", "center", salt(F.col("salts")).alias("salt"))
    middle = center.join(sets.withColumnRenamed("rep", "center"), "center").select("group", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)).alias("salt"), F.col("columns").alias("middle"))
    both = star.where(F.col("rep") != F.col("center")).join(sets, "rep").join(middle, ["group", "salt"])
    counted = both.select("group", "rep", "n", "center", F.size(F.array_intersect("columns", "middle")).cast("bigint").alias("inter"), (F.size("columns") + F.size("middle")).cast("bigint").alias("total"))
    union = F.col("total") - F.col("inter")
    measured = scratch.written(few(counted.select("group", "rep", "n", "center", (1 - F.col("inter") / union).alias("dist"), (100 * F.col("inter") >= percent * union).alias("linked"))), "star")
    links = [measured.where("linked").select(F.least("center", "rep").alias("a"), F.greatest("center", "rep").alias("b"))]
    if measured.where("NOT linked").limit(1).count() == 0:
        return links
    # cells of sizes and distances between which no link can leap
    p, wide = percent / 100, 1 + 1e-9
    size_band = F.floor(F.log("n") / F.lit(max(math.log(1 / p), 1e-6) * wide)).cast("int").alias("x")
    far_band = F.floor(F.col("dist") / F.lit(max(1 - p, 1e-6) * wide)).cast("int").alias("y")
    own = held.join(center.select("group", F.col("center").alias("rep")), ["group", "rep"], "left_semi")
    placed = measured.select("group", "rep", "n", "dist", "linked").union(own.select("group", "rep", "n", F.lit(0.0), F.lit(True)))
    placed = scratch.written(few(placed.select("group", "rep", "n", "linked", size_band, far_band)), "cells")
    cells = placed.groupBy("group", "x", "y").agg(_tiles(F.lit(True)).alias("tiles"), _tiles(~F.col("linked")).alias("far_tiles"))
    beside = F.array(*[F.struct((F.col("x") + i).alias("p"), (F.col("y") + j).alias("q")) for i in (-1, 0, 1) for j in (-1, 0, 1)])
    met = cells.where("far_tiles > 0").select("group", F.col("x").alias("u"), F.col("y").alias("v"), "far_tiles", F.explode(beside).alias("c")).select("group", "u", "v", "far_tiles", F.col("c.p").alias("x"), F.col("c.q").alias("y"))
    met = met.join(cells.select("group", "x", "y", "tiles"), ["group", "x", "y"])
    each = lambda n: F.explode(F.sequence(F.lit(0), n - 1))
    place = ["group", "u", "v", "x", "y"]
    rows = placed.where("NOT linked").select("group", "rep", F.col("x").alias("u"), F.col("y").alias("v")).join(met, ["group", "u", "v"]).select(*place, "rep", salt(F.col("far_tiles")).alias("i"), each(F.col("tiles")).alias("j"), F.lit(0).alias("side"))
    columns = placed.select("group", "rep", "x", "y").join(met, ["group", "x", "y"]).select(*place, "rep", salt(F.col("tiles")).alias("j"), each(F.col("far_tiles")).alias("i"), F.lit(1).alias("side"))
    tiles = rows.unionByName(columns).join(sets, "rep")

    def product(table: pa.Table) -> pa.Table:
        side = table["side"].to_numpy()
        reps, values = table["rep"].to_pylist(), table["columns"].combine_chunks()
        at, flat = values.offsets.to_numpy(), values.values.to_numpy()
        pick = [np.flatnonzero(side == k) for k in (0, 1)]
        edges = tile_links([[flat[at[i] : at[i + 1]] for i in rows_] for rows_ in pick], percent)
        a = [reps[pick[0][i]] for i, _ in edges]
        b = [reps[pick[1][j]] for _, j in edges]
        return pa.table({"a": pa.array(a, table["rep"].type), "b": pa.array(b, table["rep"].type)})

    kind = sets.schema["rep"].dataType.simpleString()
    return [*links, tiles.groupBy(*place, "i", "j").applyInArrow(product, f"a {kind}, b {kind}")]


def tile_links(sides: list[list[np.ndarray]], percent: int, step: int = 4096) -> list[tuple[int, int]]:
    """Links between the sets of two lists that leave the components as all links would.

    Overlaps are accumulated over blocks of columns by dense products.
    """
    a, b = sides
    if not a or not b:
        return []
    flat = [np.concatenate(x) for x in sides]
    owner = [np.repeat(np.arange(len(x)), [len(s) for s in x]) for x in sides]
    shared = np.intersect1d(np.unique(flat[0]), np.unique(flat[1]), assume_unique=True)
    overlap = np.zeros((len(a), len(b)), np.float64)
    for k in range(0, len(shared), step):
        block, dense = shared[k : k + step], []
        for values, rows in zip(flat, owner, strict=True):
            place = np.minimum(np.searchsorted(block, values), len(block) - 1)
            hit = block[place] == values
            one = np.zeros((int(rows[-1]) + 1, len(block)), np.float32)
            one[rows[hit], place[hit]] = 1
            dense.append(one)
        overlap += dense[0] @ dense[1].T
    size_a, size_b = np.array([len(s) for s in a], float), np.array([len(s) for s in b], float)
    linked = 100 * overlap >= percent * (size_a[:, None] + size_b[None, :] - overlap)
    parent = list(range(len(a) + len(b)))

    def root(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    out = []
    for i, j in zip(*(x.tolist() for x in np.nonzero(linked)), strict=True):
        x, y = root(i), root(len(a) + j)
        if x != y:
            parent[x] = y
            out.append((i, j))
    return out


def jaccard_components(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT, text: str = "text", key: str = "doc_id", scratch: Scratch | None = None) -> DataFrame:
    """(key, n_shingles, component_id) of every row. A caller's scratch may be closed when the result has been read."""
    scratch = scratch or Scratch(docs.sparkSession)
    kind = docs.schema[key].dataType.simpleString()
    rows = scratch.held(_rows(docs, width, percent, text, key, scratch))
    classes = rows.where("sig IS NOT NULL AND k IS NOT NULL").groupBy("sig").agg(F.min("k").alias("rep"), F.first("n").alias("n"), F.first("columns").alias("columns"))
    classes = scratch.held(classes)
    classes.count()  # in all tasks, before the sizes are written by few
    sizes = scratch.written(few(rows.select("k", "n", "sig")), "sizes")
    scratch.drop(rows)
    # so many partitions, whatever their sizes, that a task sorts few postings at a time
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    postings = classes.select("rep", "n", F.explode("columns").alias("h")).where("h IS NOT NULL").repartition(parts, "h")
    # columns that hold the same rows are one block of weight w: found by sums over the rows' hashes
    same, mark = Window.partitionBy("h"), F.xxhash64("rep")
    sums = F.count("*").over(same).alias("m"), F.bit_xor(mark).over(same).alias("x"), F.sum(F.shiftright(F.xxhash64(F.lit(7), "rep", "n"), 24)).over(same).alias("s")
    shared = scratch.held(postings.select("h", "rep", "n", *sums).where("m > 1"))
    blocks = shared.groupBy("m", "x", "s").agg(F.min("h").alias("h"), F.expr("count(*) div m").alias("w")).select("h", "w")
    # held before it is written: in fewer tasks, each would sort the postings of many partitions at once and spill them
    found = scratch.held(shared.join(blocks, "h").select(F.col("h").alias("block"), "m", "w", "rep", "n"))
    found.count()
    members = scratch.written(few(found), "members")
    scratch.drop(found, shared, classes)
    del rows, classes, postings, shared, blocks, found

    # of what two linked rows share, no more lies in large blocks than the lighter has there; only rows with as much there
    # as a link needs can link without a small block
    large = members.where(F.col("m") > WHOLE_BLOCK)
    fewest = F.least(F.lit(SHARED), F.ceil(F.first("n").cast("bigint") * F.lit(percent) / 100))
    loads = scratch.written(few(large.groupBy("rep").agg(F.sum("w").alias("load"), (F.sum("w") >= fewest).alias("heavy"))), "loads")
    large = large.join(loads.where("heavy"), "rep", "left_semi")
    small = members.where(F.col("m") <= WHOLE_BLOCK).join(loads, "rep", "left").select("block", "w", "rep", F.col("n").cast("bigint").alias("n"), F.coalesce("load", F.lit(0)).alias("load"), F.coalesce("heavy", F.lit(False)).alias("heavy"))
    side = lambda x: [F.col(c).alias(c + x) for c in ("rep", "n", "load", "heavy")]
    na, nb = F.col("n_a"), F.col("n_b")
    met = small.select("block", "w", *side("_a")).join(small.select("block", *side("_b")), "block").where("rep_a < rep_b").where(_size_bound(na, nb, percent))
    least = F.ceil((na + nb) * F.lit(percent) / F.lit(100.0 + percent))  # overlap that a link needs
    rest = F.greatest(*[n - F.least(n, n - F.ceil(n * F.lit(percent) / 100) + SHARED) for n in (na, nb)])
    enough = F.greatest(F.least(F.lit(SHARED), F.ceil(F.greatest(na, nb) * F.lit(percent) / 100)), least - rest)
    enough = enough - F.when(F.col("heavy_a") & F.col("heavy_b"), 0).otherwise(F.least("load_a", "load_b"))
    met = met.select(F.col("rep_a").alias("a"), F.col("rep_b").alias("b"), "w", enough.alias("enough"))
    pairs = scratch.written(few(met.groupBy("a", "b").agg(F.sum("w").alias("shared"), F.first("enough").alias("enough")).where("shared >= enough").select("a", "b")), "pairs")
    wanted = pairs.select(F.col("a").alias("rep")).union(pairs.select("b")).union(large.select("rep")).distinct()
    sets = scratch.held(_sets_of(docs, wanted, width, text, key))
    links = [_linked(pairs, sets, percent), *_large_blocks(large, sets, percent, scratch)]
    comps = components(reduce(DataFrame.union, links), scratch)
    same = sizes.where("sig IS NOT NULL AND k IS NOT NULL").groupBy("sig").agg(F.min("k").alias("rep"), F.count("*").alias("copies"))
    moved = same.join(comps.withColumnRenamed("node", "rep"), "rep", "left").where("copies > 1 OR comp IS NOT NULL").select("sig", F.coalesce("comp", "rep").alias("component_id"))
    moved = scratch.written(few(moved), "components")
    scratch.drop(*scratch.frames, *[df for df, _ in scratch.folders.values() if df is not sizes and df is not moved])
    out = sizes.join(moved, "sig", "left")
    return out.select(F.col("k").alias(key), F.col("n").cast("bigint").alias("n_shingles"), F.when(F.col("k").isNotNull(), F.coalesce("component_id", "k")).cast(kind).alias("component_id"))


def one_of_each(docs: DataFrame, found: DataFrame, key: str = "doc_id") -> DataFrame:
    """The documents that are the first of their component. Those without a key all stay; of rows
    that repeat a key all stay or go together."""
    return docs.join(found.where(F.col(key) != F.col("component_id")).select(key).distinct(), key, "left_anti").select(docs.columns)


#: All pairs that share a shingle, counted in full; for small tables.
ORACLE = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+'), []) AS w FROM documents
), sh AS (
  SELECT DISTINCT doc_id, hash(g) AS g FROM (SELECT doc_id, array_to_string(w[p:p + 2], ' ') AS g FROM w, unnest(range(1, greatest(len(w) - 2, 1) + 1)) AS u(p) WHERE len(w) > 0)
), n AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS i FROM sh a JOIN sh b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL),
l AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * i >= 90 * (x.n + y.n - i)),
e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r(doc_id, c) AS (SELECT doc_id, doc_id FROM n UNION SELECT e.b, r.c FROM r JOIN e ON e.a = r.doc_id)
SELECT w.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, coalesce(min(r.c), w.doc_id)::BIGINT AS component_id
FROM w LEFT JOIN n USING (doc_id) LEFT JOIN r USING (doc_id) GROUP BY w.doc_id, n.n
"""
