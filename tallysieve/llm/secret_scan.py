"""Secret scans: three fixed patterns, plus zstandard novelty primed by dictionaries.

A candidate of the novelty method is a long run of key characters that stands close after
a sensitive word. Its marginal size is what it adds to the compressed size of the text
around it, under a dictionary of common identifiers. Copies of the candidate, or of its value
behind an equals sign, are no part of the surroundings, so that a key is not explained by
itself. Strings that neither the surroundings nor the dictionary explain are reported, unless
a fixed pattern already covers them.

Offsets are code points, end exclusive. The span of an assignment, which is what gets masked,
is its value (group 2); its match begins with the name before. Digests list whole matches.
Edge cases: null and empty texts have no spans; overlaps between kinds all stay; repeated
rows give repeated results; an empty table gives an empty result.
"""

from __future__ import annotations

import re
from typing import NamedTuple

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tallysieve.llm.arrow_rows import map_rows, texts_of

ASSIGN, ACCESS, HEX, NOVEL = "assign", "access", "hex", "novel"
KINDS = (ASSIGN, ACCESS, HEX, NOVEL)


def _either_case(word: str) -> str:
    return "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in word)


_NAMES = "|".join([*map(_either_case, ("password", "passwd", "secret", "token")), f"{_either_case('api')}_?{_either_case('key')}"])
_ASSIGN = re.compile(rf"""({_NAMES})["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{32,}")

#: Words beside which a random-looking string counts as sensitive.
SENSITIVE = ("access", "api", "auth", "bearer", "cert", "client", "cookie", "credential", "jwt", "key", "login", "passphrase", "passw", "private", "pwd", "secret", "session", "sig", "token")
#: Identifiers and fragments that are no secrets, as priming for the compressor.
IDENTIFIERS = (
    "import from return class def function const static public private protected void string integer boolean true false null none "
    "config settings environment variable value default example sample placeholder changeme your-key-here your_token_here xxxxxxxx "
    "username password account service endpoint request response header content-type authorization bearer basic application/json "
    "https://www. http:// localhost .example.com .com/ .org/ index.html version release update timestamp created_at updated_at "
    "abcdefghijklmnopqrstuvwxyz ABCDEFGHIJKLMNOPQRSTUVWXYZ 0123456789 0123456789abcdef 1234567890 00000000 ffffffff deadbeef "
    "database connection client_id client_secret access_token refresh_token api_key secret_key private_key public_key session_id "
    "-----BEGIN PRIVATE KEY----- -----END PRIVATE KEY----- ssh-rsa user-agent document identifier description parameter argument"
)
LEAST = 20
_CANDIDATE = re.compile(rf"[A-Za-z0-9+/_=-]{{{LEAST},}}")
_CONTEXT = re.compile("|".join(map(_either_case, SENSITIVE)))
BEFORE, AROUND = 48, 256


class Span(NamedTuple):
    kind: str
    start: int
    end: int
    marginal: int | None
    #: Where the whole match begins; it ends with the span.
    match: int


def value_of(word: str) -> str:
    """The part behind the last equals sign that is no padding, if it is as long as a candidate; else all."""
    value = word.rstrip("=").rpartition("=")[2]
    return value if len(value) >= LEAST else word


def without(text: str, word: str, begin: int, end: int, low: int, high: int) -> str:
    """text[begin:end] less what belongs to copies of the word within low .. high, also to those that a bound cuts."""
    out, at = [], begin
    seek = max(low, begin - len(word) + 1)
    while (i := text.find(word, seek, min(high, end + len(word) - 1))) >= 0:
        out.append(text[at:i])
        seek = i + len(word)
        at = max(at, seek)
    out.append(text[at:end])
    return "".join(out)


class Novelty:
    """Marginal compressed bytes under an identifier dictionary."""

    def __init__(self, identifiers: str = IDENTIFIERS, ratio: float = 0.6, level: int = 6):
        primed = zstandard.ZstdCompressionDict(identifiers.encode(), dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        self.packer = zstandard.ZstdCompressor(level=level, dict_data=primed, write_content_size=False, write_dict_id=False)
        self.ratio = ratio

    def marginal(self, before: str, candidate: str, after: str) -> int:
        around = f"{before}{after}".encode()
        return len(self.packer.compress(around + candidate.encode())) - len(self.packer.compress(around))

    def spans(self, text: str, taken: list[Span]) -> list[Span]:
        found = []
        for m in _CANDIDATE.finditer(text):
            s, e = m.span()
            word = m.group()
            if not _CONTEXT.search(text, max(0, s - BEFORE), s):
                continue
            if any(x.start < e and s < x.end for x in taken):
                continue
            value = value_of(word)
            before = without(text, value, max(0, s - AROUND), s, 0, s)
            added = self.marginal(before, word, without(text, value, e, min(len(text), e + AROUND), e, len(text)))
            if added >= self.ratio * len(word):
                found.append(Span(NOVEL, s, e, added, s))
        return found


def base_spans(text: str) -> list[Span]:
    """Matches of the fixed patterns, each kind leftmost and non-overlapping on its own."""
    found = [Span(ASSIGN, *m.span(2), None, m.start()) for m in _ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 8]
    if "AKIA" in text:
        found += [Span(ACCESS, *m.span(), None, m.start()) for m in _ACCESS.finditer(text) if m.end() - m.start() >= 16]
    return found + [Span(HEX, *m.span(), None, m.start()) for m in _HEX.finditer(text)]


def scan(text: str, novelty: Novelty) -> list[Span]:
    base = base_spans(text)
    return sorted(base + novelty.spans(text, base), key=lambda x: (x.start, KINDS.index(x.kind)))


def redact(text: str, spans: list[Span]) -> str:
    """The text with each secret (overlapping ones together) replaced by a mark of its kind."""
    out, at = [], 0
    for x in spans:
        if x.start >= at:
            out += [text[at : x.start], f"<{x.kind}>"]
        at = max(at, x.end)
    return "".join([*out, text[at:]])


_SPANS = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64()), ("marginal", pa.int32()), ("match", pa.int64())]))


def scan_frame(df: DataFrame, text: str = "text", key: str = "doc_id", ratio: float = 0.6) -> DataFrame:
    """(key, spans) of every row; spans: array of kind, start, end, marginal bytes (of novel ones) and begin of the match."""

    def make():
        novelty = Novelty(ratio=ratio)

        def work(keys, texts):
            rows = [[x._asdict() for x in scan(t, novelty)] for t in texts_of(texts)]
            return {"k": pa.array(keys), "spans": pa.array(rows, _SPANS)}

        return work

    schema = f"k {df.schema[key].dataType.simpleString()}, spans array<struct<kind:string,start:bigint,end:bigint,marginal:int,match:bigint>>"
    return map_rows(df, [key, text], make, schema).withColumnRenamed("k", key)


def redact_frame(df: DataFrame, text: str = "text", ratio: float = 0.6) -> DataFrame:
    """The rows with their secrets masked; all other columns unchanged."""

    @F.arrow_udf("string")
    def masked(values: pa.Array) -> pa.Array:
        novelty = Novelty(ratio=ratio)
        return pa.array([redact(t, scan(t, novelty)) if t else t for t in values.to_pylist()], pa.string())

    return df.withColumn(text, masked(df[text]))


def span_digest(found: DataFrame, key: str = "doc_id") -> DataFrame:
    """Counts of the fixed patterns and digests of the whole matches, by begin, then kind."""
    kinds = F.array(*map(F.lit, KINDS))
    found = found.withColumn("spans", F.array_sort(F.transform("spans", lambda x: F.struct(x.match.alias("start"), F.array_position(kinds, x.kind).alias("at"), x.end.alias("end"), x.kind.alias("kind")))))
    base = F.filter("spans", lambda x: x.kind != NOVEL)
    listed = lambda spans: F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x.kind, x.start.cast("string"), x.end.cast("string"))), ",")
    count = lambda kind: F.size(F.filter("spans", lambda x: x.kind == kind)).cast("bigint").alias(f"n_{kind}")
    return found.select(key, *map(count, (ASSIGN, ACCESS, HEX)), F.sha2(listed(base), 256).alias("base_sha256"), listed(F.col("spans")).alias("spans"), count(NOVEL))
