import pytest

from tallysieve.llm import bpe_codec, decontam, ngram_join, pii_feistel, prefix_hash, quality_gam, queries, repair_store, secret_scan, token_counts, toxicity_mil
from tallysieve.llm.tables import public_vocabulary, shared_folder

ROWS = [(1, "Some text, with a word.", "en", "s", 3), (1, "Some text, with a word.", "en", "s", 3), (2, None, None, None, None), (None, "no id", "de", "s", 1), (3, "", "en", None, 0), (4, "x" * 200_000, "en", "s", 9)]
SCHEMA = "doc_id bigint, text string, lang string, source string, k bigint"  # k and words as other columns clash with inner names


def frames(spark):
    docs = spark.createDataFrame(ROWS, SCHEMA).withColumnRenamed("k", "n_chars").selectExpr("*", "1 AS k", "'z' AS spans", "2 AS h", "3 AS sig")
    return docs, docs.limit(0), spark.createDataFrame([(1, 1, 0), (4, 0, 1)], "doc_id bigint, quality int, toxic int")


def operators(spark, labels):
    items = spark.createDataFrame([(1, "some text with a word")], "item_id bigint, text string")
    codec = bpe_codec.codec_from_file(public_vocabulary("byte_bpe_multi_50k.tiktoken"))
    return {
        "bpe": lambda d: bpe_codec.roundtrip_frame(d, codec),
        "encode": lambda d: bpe_codec.decode_frame(bpe_codec.encode_frame(d, codec), codec),
        "secrets": lambda d: secret_scan.span_digest(secret_scan.scan_frame(d)),
        "redact": secret_scan.redact_frame,
        "pii": lambda d: pii_feistel.pseudonymise(d, "k"),
        "decontam": lambda d: decontam.contamination_digest(decontam.contamination(d, items)),
        "prefix": lambda d: prefix_hash.neighbour_frame(d, prefix_hash.compared, prefix_hash.FINGERPRINT_COLUMNS),
        "prints": prefix_hash.fingerprint_frame,
        "toxicity": lambda d: toxicity_mil.score_frame(d, toxicity_mil.fit_frame(d, labels)),
        "quality": lambda d: quality_gam.score_frame(d, quality_gam.fit_frame(d, labels)),
        "join": ngram_join.jaccard_components,
    }


@pytest.mark.parametrize("name", ["bpe", "encode", "secrets", "redact", "pii", "decontam", "prefix", "prints", "toxicity", "quality", "join"])
def test_odd_rows_and_empty_tables(spark, name):
    docs, empty, labels = frames(spark)
    run = operators(spark, labels)[name]
    assert len(run(docs).collect()) == len(ROWS)
    assert run(empty).collect() == []


def test_store_of_odd_rows(spark):
    docs, empty, _ = frames(spark)
    with open(public_vocabulary("byte_bpe_50k.json"), encoding="utf-8") as f:
        vocabulary = f.read()
    for frame, n in ((docs, len(ROWS)), (empty, 0)):
        path = shared_folder(spark, "test-store")
        repair_store.write_store(frame, vocabulary, path, shard=1000)
        rows = repair_store.decoded(repair_store.read_store(spark, path), "doc_id", repair_store.with_ids, "n_tokens bigint, ids binary").collect()
        assert len(rows) == n
        before = 0
        for r in sorted(rows, key=lambda r: r.start):
            assert r.start == before and len(r.ids) == 4 * r.n_tokens and r.ids[-4:] == bytes(4)
            before += r.n_tokens


def test_store_starts_after_files_whose_counts_look_like_text(spark):
    # as bytes, the lowest first, such counts hold characters of two bytes in UTF-8
    with open(public_vocabulary("byte_bpe_50k.json"), encoding="utf-8") as f:
        vocabulary = f.read()
    path = shared_folder(spark, "test-starts")
    lengths = (0xAEC2, 0xA1C3, 5)
    docs = spark.createDataFrame([(i, " a" * (n - 1)) for i, n in enumerate(lengths)], "doc_id bigint, text string")
    repair_store.write_store(docs, vocabulary, path, files=3)
    rows = repair_store.decoded(repair_store.read_store(spark, path), "doc_id", repair_store.with_checksums, "n_tokens bigint, ids_crc32 bigint").collect()
    assert sorted((r.doc_id, r.start, r.n_tokens) for r in rows) == [(i, sum(lengths[:i]), n) for i, n in enumerate(lengths)]


def test_ledger_is_idempotent_and_compacts(spark):
    ledger = token_counts.CountLedger(spark, shared_folder(spark, "test-ledger"))
    assert ledger.totals().collect() == []
    rows = spark.createDataFrame([("insert", "s", "en", "v1", 5, None, 2), ("insert", None, "en", "v1", None, None, 1)], "op string, source string, lang string, tokenizer_version string, n_tokens bigint, old_tokens bigint, weight bigint")
    change = spark.createDataFrame([("revise", "s", "en", "v1", 7, 5, 1), ("delete", None, "en", "v1", 0, None, 1)], rows.schema)
    assert ledger.commit("a", rows) and not ledger.commit("a", rows) and ledger.commit("b", change)
    want = [("s", "en", "v1", 2, 12)]
    assert [tuple(r) for r in ledger.totals().collect()] == want
    assert ledger.compact() and not ledger.commit("b", change) and [tuple(r) for r in ledger.totals().collect()] == want
    assert ledger.commit("c", change.limit(0)) and ledger.commit("d", rows) and ledger.compact() and ledger.committed() == ["a", "b", "c", "d"]
    assert {tuple(r) for r in ledger.totals().collect()} == {("s", "en", "v1", 4, 22), (None, "en", "v1", 1, 0)}


def test_one_of_two_writers_makes_a_record_and_a_lost_one_is_replaced(spark):
    ledger = token_counts.CountLedger(spark, shared_folder(spark, "test-ledger"))
    assert ledger._record("commits", "a", {"data": "x"}) and not ledger._record("commits", "a", {"data": "y"})
    assert ledger._read("commits", "a") == {"data": "x"}
    fs, at = ledger._fs(f"{ledger.folder}/commits/b")
    fs.create(at, False).close()  # lost between the making and the writing
    assert ledger.committed() == ["a"] and ledger._record("commits", "b", {"data": "z"}) and ledger.committed() == ["a", "b"]
    with pytest.raises(ValueError):
        ledger.commit("a/b", spark.createDataFrame([], "op string, source string, lang string, tokenizer_version string, n_tokens bigint, old_tokens bigint, weight bigint"))


def test_token_counts_by_libraries_and_patterns(spark, sf_dir):
    import re
    from collections import Counter

    from tallysieve import _tokenizer_assets
    import tiktoken
    from tokenizers import Tokenizer

    vocabularies = queries._vocabularies()
    library = Tokenizer.from_str(vocabularies["byte_bpe_50k"])
    ranks = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bpe_codec.read_ranks(vocabularies["byte_bpe_multi_50k"]), special_tokens={})
    count = {
        "words/1": lambda t: len(re.findall(token_counts.PATTERNS["words/1"], t)), "pieces/1": lambda t: len(re.findall(token_counts.PATTERNS["pieces/2"], t)),
        "byte_bpe_50k": lambda t: len(library.encode(t, add_special_tokens=False).ids), "byte_bpe_multi_50k": lambda t: len(ranks.encode_ordinary(t)),
    }
    docs, empty, _ = frames(spark)
    odd = docs.select("doc_id", "text", "lang", "source").unionByName(spark.createDataFrame([(7, "a<|endoftext|>b 12", "en", "t"), (8, "12345 \u00e9\U0001f600", None, "t"), (9, "a<|endoftext|>b 12", "de", None)], "doc_id bigint, text string, lang string, source string"))
    for frame in (spark.read.parquet(f"{sf_dir}/documents.parquet"), odd, empty):
        seen, want = set(), Counter()
        for r in sorted(frame.collect(), key=lambda r: (r.doc_id is None, r.doc_id or 0)):
            if r.text is None or r.text not in seen:
                seen.add(r.text)
                for v, n in count.items():
                    want[r.source, r.lang, v, "docs"] += 1
                    want[r.source, r.lang, v, "tokens"] += n(r.text or "")
        got = Counter()
        for r in token_counts.maintain(token_counts.CountLedger(spark, shared_folder(spark, "test-ledger")), frame, vocabularies).collect():
            got[r.source, r.lang, r.tokenizer_version, "docs"], got[r.source, r.lang, r.tokenizer_version, "tokens"] = r.n_docs, r.n_tokens
        assert got == want


def test_pipeline_by_plain_versions(spark, sf_dir):
    """Each stage against a plain version of it, on rows with nulls, repeats and clashing names too."""
    import hashlib
    import re

    import corpus_pipeline
    from tallysieve import _tokenizer_assets
    import tiktoken

    assert [name for name, _ in corpus_pipeline.STAGES] == ["toxicity", "near_duplicates", "decontamination", "secrets", "tokens"]
    stage = dict(corpus_pipeline.STAGES)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    odd = spark.createDataFrame([(9001, None, "en", "s", 0), (9002, "", "en", "s", 0), (None, "no id at all here to be seen", "de", None, 28), (9003, "twice the same id", "en", "s", 17), (9003, "twice the same id", "en", "s", 17), (9004, "password = hunter2hunter2 is one", "en", "s", 32)], docs.schema)
    docs = docs.unionByName(odd)
    rows = docs.collect()

    model = toxicity_mil.fit_frame(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    want = sorted((r for r in rows if model.score(model.spans(r.text or "", {})) < 0.5), key=str)
    one = spark.createDataFrame(stage["toxicity"](spark, docs, sf_dir).collect(), docs.schema)
    assert sorted(one.collect(), key=str) == want and len(want) < len(rows)

    sets = {}
    for r in want:
        words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m.group().lower(), r.text or ""))
        sets[r.doc_id] = {tuple(words[k : k + 5]) for k in range(len(words) - 4)} if len(words) >= 5 else {tuple(words)} if words else set()
    first = {k: k for k in sets}

    def root(k):
        return k if first[k] == k else root(first[k])

    keys = sorted(k for k in sets if k is not None)
    for i, a in enumerate(keys):
        for b in keys[i + 1 :]:
            if sets[a] and sets[b] and min(len(sets[a]), len(sets[b])) >= 0.8 * max(len(sets[a]), len(sets[b])):
                both = len(sets[a] & sets[b])
                if 100 * both >= 80 * (len(sets[a]) + len(sets[b]) - both):
                    x, y = sorted((root(a), root(b)))
                    first[y] = x
    want = [r for r in want if r.doc_id is None or root(r.doc_id) == r.doc_id]
    two = spark.createDataFrame(stage["near_duplicates"](spark, one, sf_dir).collect(), docs.schema)
    assert sorted(two.collect(), key=str) == want

    split = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m.group().lower(), t or ""))
    windows = set()
    for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect():
        words = split(r.text)
        windows |= {tuple(words[k : k + 10]) for k in range(max(1, len(words) - 9))} if words else set()
    sizes = {len(w) for w in windows}
    hit = lambda words: any(tuple(words[k : k + n]) in windows for n in sizes for k in range(len(words) - n + 1))
    clean = [r for r in want if not hit(split(r.text))]
    three = spark.createDataFrame(stage["decontamination"](spark, two, sf_dir).collect(), docs.schema)
    assert sorted(three.collect(), key=str) == clean and len(clean) < len(want)

    novelty = secret_scan.Novelty()
    masked = [secret_scan.redact(r.text, secret_scan.scan(r.text, novelty)) if r.text else r.text for r in clean]
    four = spark.createDataFrame(stage["secrets"](spark, three, sf_dir).collect(), docs.schema)
    assert four.columns == docs.columns and sorted(map(str, (r.text for r in four.collect()))) == sorted(map(str, masked)) and masked != [r.text for r in clean]
    assert all(r.n_chars == (None if r.text is None else len(r.text)) for r in four.collect())

    with open(public_vocabulary("byte_bpe_multi_50k.tiktoken"), "rb") as f:
        library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bpe_codec.read_ranks(f.read()), special_tokens={})
    import numpy as np

    digest = lambda t: hashlib.sha256(np.array(library.encode_ordinary(t or ""), "<u4").tobytes()).hexdigest()
    last = stage["tokens"](spark, four, sf_dir).collect()
    assert sorted((r.ids_sha256, r.decoded_sha256) for r in last) == sorted((digest(t), hashlib.sha256((t or "").encode()).hexdigest()) for t in masked)
    for f in stage.values():
        assert f(spark, docs.limit(0), sf_dir).collect() == []
