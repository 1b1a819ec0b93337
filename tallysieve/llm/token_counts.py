"""Delta-maintained token counts by source, language and tokenizer version.

Changes are signed: an insert adds a document and its tokens, a delete takes them away, a
revision adds the difference of its counts. A batch is reduced to one row for each group it
touches and written to a folder of its own; it counts once a record under its name, which
only one writer can make, points to that folder. A batch that has a record is not counted
again, so a retried commit changes nothing, even while another driver runs the same one.
Totals are sums over the recorded batches; ``compact`` folds them into one.

Tokenizer versions are vocabularies of the tokenizers library (JSON), rank files as tiktoken
reads them, and patterns whose matches are counted. All are counted in one pass over the texts, which
finds pre-tokens once for all vocabularies and identical texts of a slice once for all.

Edge cases: null counts are zero, null and empty texts have no tokens, null source or language form a group of their own, groups
whose documents and tokens cancel out do not appear, an empty batch commits nothing but its
name, repeated rows count as often as they occur, and further columns are ignored. A record
without content is one whose writer was lost while making it: it does not count, and the
next commit of that batch replaces it.
"""

from __future__ import annotations

import hashlib
import json
import uuid
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tallysieve.llm import bpe_codec, repair_store
from tallysieve.llm import textvec as tv
from tallysieve.llm.arrow_rows import map_rows, texts_of
from tallysieve.llm.tables import Scratch, delete, few

GROUP = ("source", "lang", "tokenizer_version")
_DELTA = "source string, lang string, tokenizer_version string, n_docs bigint, n_tokens bigint"

#: Patterns of the built-in versions; a text's count is the number of matches.
PATTERNS = {
    "words/1": r"[^\x09-\x0D\x20]+",
    "pieces/1": r"[A-Za-z]+|[0-9]+|[^A-Za-z0-9\x09-\x0D\x20]",
    "pieces/2": r"[A-Za-z]+|[0-9]|[^A-Za-z0-9\x09-\x0D\x20]",
}
_SPACE, _LETTER, _DIGIT, _MARK = range(4)
_KIND = np.array([_SPACE if c == 32 or 9 <= c <= 13 else _DIGIT if chr(c).isdigit() else _LETTER if chr(c).isalpha() else _MARK for c in range(128)], np.uint8)


def pattern_counts(chunk: tv.Chunk) -> dict[str, np.ndarray]:
    """Matches of the built-in patterns in each text of a chunk."""
    n = len(chunk.cp)
    kind = _KIND[np.minimum(chunk.cp, 127)]
    kind[chunk.cp > 127] = _MARK
    first = np.zeros(n + 1, bool)
    first[chunk.offsets] = True
    begins = first[:n].copy()
    begins[1:] |= kind[1:] != kind[:-1]

    def number(flag: np.ndarray) -> np.ndarray:
        total = np.concatenate([[0], np.cumsum(flag)])
        return total[chunk.offsets[1:]] - total[chunk.offsets[:-1]]

    word = kind != _SPACE
    starts = word.copy()
    starts[1:] &= ~word[:-1] | first[1:n]
    single = number((kind == _LETTER) & begins) + number(kind == _MARK)
    return {"words/1": number(starts), "pieces/1": single + number((kind == _DIGIT) & begins), "pieces/2": single + number(kind == _DIGIT)}


def counted(docs: DataFrame, vocabularies: dict[str, str | bytes], text: str = "text", key: str = "doc_id") -> DataFrame:
    """(k, source, lang, same, counts): of every row a digest of its text (null for null) and its tokens under each version, in the order of ``versions``.

    A vocabulary is the text of a tokenizers file or the bytes of a rank file.
    """
    ranks = {name: bpe_codec.BpeCodec(bpe_codec.read_ranks(v)) for name, v in vocabularies.items() if isinstance(v, bytes)}
    files = {name: v for name, v in vocabularies.items() if isinstance(v, str)}
    shared = docs.sparkSession.sparkContext.broadcast((ranks, files))
    names = versions(vocabularies)

    def make():
        codecs, texts_of_files = shared.value
        encoders = {name: codec.encoder() for name, codec in codecs.items()}
        defaults = {name: repair_store.default_encoder(v) for name, v in texts_of_files.items()}

        def count(texts: list[str]) -> np.ndarray:
            chunk = tv.Chunk(texts)
            found = pattern_counts(chunk) | {n: e.counts(chunk) for n, e in encoders.items()} | {n: e.counts(texts, chunk) for n, e in defaults.items()}
            return np.stack([found[n] for n in names], axis=1)

        def work(keys, sources, langs, texts):
            number: dict[str, int] = {}
            place = [number.setdefault(t, len(number)) for t in texts_of(texts)]
            distinct = list(number)
            rows = np.concatenate([np.zeros((0, len(names)), np.int64), *(count(distinct[a:b]) for a, b in tv.chunked(distinct))])
            same = [hashlib.md5(t.encode()).digest() for t in distinct]
            flat = rows[place].astype(np.int64).ravel()
            at = np.arange(len(texts) + 1, dtype=np.int32) * len(names)
            return {
                "k": pa.array(keys), "source": pa.array(sources, pa.string()), "lang": pa.array(langs, pa.string()),
                "same": pa.array([None if t is None else same[i] for t, i in zip(texts, place, strict=True)], pa.binary()), "counts": pa.ListArray.from_arrays(pa.array(at), pa.array(flat)),
            }

        return work

    own = docs.select(docs[key].alias("k"), docs["source"].cast("string").alias("source"), docs["lang"].cast("string").alias("lang"), docs[text].alias("body"))
    return map_rows(own, own.columns, make, f"k {docs.schema[key].dataType.simpleString()}, source string, lang string, same binary, counts array<bigint>")


def versions(vocabularies: dict[str, str | bytes]) -> list[str]:
    return [*PATTERNS, *vocabularies]


class CountLedger:
    """Recorded batches of signed count deltas in one folder.

    data/<unique> has a batch's rows; commits/<batch> is its record: the name of that folder.
    folds/<number> is the record of a compaction: its folder and the batches and folds it stands for.
    """

    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder = spark, folder

    def _fs(self, path: str):
        at = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return at.getFileSystem(self.spark._jsc.hadoopConfiguration()), at

    def _names(self, kind: str) -> list[str]:
        fs, at = self._fs(f"{self.folder}/{kind}")
        return sorted(x.getPath().getName() for x in fs.listStatus(at)) if fs.exists(at) else []

    def _read(self, kind: str, name: str) -> dict:
        """A record's content; empty if there is none, or none yet."""
        fs, at = self._fs(f"{self.folder}/{kind}/{name}")
        if not fs.exists(at):
            return {}
        stream = fs.open(at)
        try:
            held = self.spark._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
        finally:
            stream.close()
        return json.loads(held) if held.endswith("}") else {}

    def _record(self, kind: str, name: str, content: dict) -> bool:
        """Make a record unless there is one; False if another writer was first."""
        fs, at = self._fs(f"{self.folder}/{kind}/{name}")
        if fs.exists(at):
            if self._read(kind, name):
                return False
            fs.delete(at, False)  # its writer was lost before it had written anything
        try:
            stream = fs.create(at, False)
        except Exception as e:
            if "AlreadyExists" in str(e):
                return False
            raise
        stream.write(bytearray(json.dumps(content).encode()))
        stream.close()
        return True

    def _current(self) -> dict[str, str]:
        """Folder of each batch or fold that counts by itself."""
        held = {f"commits/{n}": self._read("commits", n) for n in self._names("commits")} | {f"folds/{n}": self._read("folds", n) for n in self._names("folds")}
        folded = {x for r in held.values() for x in r.get("folds", ())}
        return {n: r["data"] for n, r in held.items() if r and n not in folded}

    def committed(self) -> list[str]:
        """Names of the recorded batches, folded ones too."""
        return [n for n in self._names("commits") if self._read("commits", n)]

    def commit(self, batch: str, changes: DataFrame) -> bool:
        """Add a batch of changes: op (insert, delete or revise), the group's columns, n_tokens, for
        revisions old_tokens, and weight (documents that a row stands for). False if it was there."""
        return self.commit_all(changes.withColumn("batch", F.lit(batch)), [batch])[batch]

    def commit_all(self, changes: DataFrame, batches: list[str]) -> dict[str, bool]:
        """The same for the rows of several batches (column batch), in one job."""
        new = [b for b in batches if not self._read("commits", b)]
        if new:
            revise = F.col("op") == "revise"
            sign = F.when(F.col("op") == "insert", 1).when(F.col("op") == "delete", -1).otherwise(0)
            tokens = F.coalesce(F.col("n_tokens"), F.lit(0)) * F.when(revise, 1).otherwise(sign) - F.when(revise, F.coalesce(F.col("old_tokens"), F.lit(0))).otherwise(0)
            mine = changes.where(F.col("batch").isin(new)).groupBy("batch", *GROUP)
            delta = mine.agg(F.sum(sign * F.col("weight")).cast("bigint").alias("n_docs"), F.sum(tokens * F.col("weight")).cast("bigint").alias("n_tokens"))
            unique = uuid.uuid4().hex
            few(delta).write.partitionBy("batch").parquet(f"{self.folder}/data/{unique}")
        return {b: b in new and self._record("commits", b, {"data": f"{unique}/batch={_escaped(b)}"}) for b in batches}

    def totals(self) -> DataFrame:
        return self._sum(list(self._current().values()))

    def _sum(self, folders: list[str]) -> DataFrame:
        paths = [p for p in (f"{self.folder}/data/{x}" for x in folders) if (found := self._fs(p))[0].exists(found[1])]  # an empty batch has no rows
        if not paths:
            return self.spark.createDataFrame([], _DELTA)
        total = self.spark.read.schema(_DELTA).parquet(*paths).groupBy(*GROUP).agg(F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens"))
        return total.where("n_docs != 0 OR n_tokens != 0")

    def compact(self) -> bool:
        """Fold all batches into one; their records stay, so that a late retry still changes nothing.

        The fold's number is taken before the batches are looked up and its record made after the sum is
        written: if another compaction ends in between, the number is used and this one has no effect (False).
        The folders that a recorded fold stands for are then of no use and deleted."""
        number = f"{len(self._names('folds')) + 1:08d}"
        held = self._current()
        if not held:
            return False
        unique = uuid.uuid4().hex
        few(self._sum(list(held.values()))).write.parquet(f"{self.folder}/data/{unique}")
        if not self._record("folds", number, {"data": unique, "folds": sorted(held)}):
            delete(self.spark, f"{self.folder}/data/{unique}")
            return False
        for data in held.values():
            delete(self.spark, f"{self.folder}/data/{data}")
        return True


def _escaped(name: str) -> str:
    if not name or not all(c.isascii() and (c.isalnum() or c in "-_.") for c in name):
        raise ValueError("names of batches are letters, digits, hyphens, underscores and dots")
    return name


def changes(rows: DataFrame, batch: str, op: str, version: str, tokens: Column, old: Column | None = None, weight: Column | None = None) -> DataFrame:
    return rows.select(
        F.lit(batch).alias("batch"),
        F.lit(op).alias("op"),
        F.col("source").cast("string").alias("source"),
        F.col("lang").cast("string").alias("lang"),
        F.lit(version).alias("tokenizer_version"),
        tokens.cast("bigint").alias("n_tokens"),
        (old if old is not None else F.lit(None)).cast("bigint").alias("old_tokens"),
        (weight if weight is not None else F.lit(1)).cast("bigint").alias("weight"),
    )


def maintain(ledger: CountLedger, docs: DataFrame, vocabularies: dict[str, str | bytes], text: str = "text", key: str = "doc_id") -> DataFrame:
    """A corpus's life: every document counted under all versions but the revised one, later exact copies taken out,
    and the counts of pieces/1 revised once it splits digits (pieces/2); all batches retried."""
    scratch = Scratch(ledger.spark)
    names = versions(vocabularies)
    n_of: Callable[[str], Column] = lambda v: F.get("counts", F.lit(names.index(v)))
    live = [v for v in names if v != "pieces/2"]
    # identical texts have identical counts, so a group of copies is one weighted row for each source and language
    held, without = docs.where(docs[text].isNotNull()), docs.where(docs[text].isNull())
    rows = counted(held, vocabularies, text, key).select("k", "source", "lang", "same", *[n_of(v).alias(f"c{i}") for i, v in enumerate(names)])
    each = [F.max(f"c{i}").alias(f"c{i}") for i in range(len(names))]
    nulls = without.groupBy(F.col("source").cast("string").alias("source"), F.col("lang").cast("string").alias("lang")).agg(F.count("*").alias("n"))
    groups = scratch.held(rows.groupBy("same", "source", "lang").agg(F.count("*").alias("n"), F.min("k").alias("first"), *each))
    stays = groups.groupBy("same").agg(F.min(F.struct("first", "source", "lang", *[f"c{i}" for i in range(len(names))])).alias("s")).select("s.*")
    c = lambda v: F.col(f"c{names.index(v)}")

    def per_version(frame: DataFrame, batch: str, op: str, weight: Column) -> DataFrame:
        """One row for each version, made within the row."""
        made = F.array(*[F.struct(F.lit(v).alias("v"), (c(v) if frame is not nulls else F.lit(0).cast("bigint")).alias("t")) for v in live])
        rows = frame.select(F.lit(batch).alias("batch"), F.lit(op).alias("op"), "source", "lang", F.explode(made).alias("m"), weight.cast("bigint").alias("weight"))
        return rows.select("batch", "op", "source", "lang", F.col("m.v").alias("tokenizer_version"), F.col("m.t").alias("n_tokens"), F.lit(None).cast("bigint").alias("old_tokens"), "weight")

    batches = ["0001-inserted", "0002-copies", "0003-revised"]
    life = per_version(groups, batches[0], "insert", F.col("n")).unionByName(per_version(nulls, batches[0], "insert", F.col("n")))
    life = life.unionByName(per_version(groups, batches[1], "delete", F.col("n"))).unionByName(per_version(stays, batches[1], "insert", F.lit(1)))
    life = life.unionByName(changes(stays, batches[2], "revise", "pieces/1", c("pieces/2"), old=c("pieces/1")))
    ledger.commit_all(life, batches)
    ledger.commit_all(life, batches)  # a retry: the ledger knows the batches and writes nothing
    scratch.close()
    return ledger.totals()


#: The end state of the patterns counted directly: no ledger, no deltas.
ORACLE = r"""
WITH kept AS (
  SELECT source, lang, text FROM (SELECT *, row_number() OVER (PARTITION BY text ORDER BY doc_id) AS rn FROM documents) WHERE rn = 1 OR text IS NULL
)
SELECT source, lang, 'words/1' AS tokenizer_version, count(*)::BIGINT AS n_docs,
       sum(coalesce(len(regexp_extract_all(text, '[^\x09-\x0D\x20]+')), 0))::BIGINT AS n_tokens
FROM kept GROUP BY source, lang
UNION ALL
SELECT source, lang, 'pieces/1', count(*)::BIGINT,
       sum(coalesce(len(regexp_extract_all(text, '[A-Za-z]+|[0-9]|[^A-Za-z0-9\x09-\x0D\x20]')), 0))::BIGINT
FROM kept GROUP BY source, lang
"""
