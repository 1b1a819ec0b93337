import base64
import hashlib
import random
import re

import numpy as np
import pytest

from pyspark.sql import functions as F

from tallysieve.llm import bpe_codec, decontam, labelled, ngram_join, pii_feistel, prefix_hash, quality_gam, repair_store, secret_scan, textvec, toxicity_mil
from tallysieve.llm.tables import public_vocabulary

ALPHABET = "aB's'tredllm  \n\t \u0085é1٣²中!?_-'\U0001f600\x1c"


def random_texts(n, seed=1, size=40):
    rng = random.Random(seed)
    return ["", "'", " ", "don't 's", "''s", "x're've'll'd'm", "  a", "a  ", "\n\n a\n", "z" * 500, *("".join(rng.choice(ALPHABET) for _ in range(rng.randint(0, size))) for _ in range(n))]


def test_codec_equals_the_library_and_round_trips():
    from tallysieve import _tokenizer_assets
    import tiktoken

    codec = bpe_codec.codec_from_file(public_vocabulary("byte_bpe_multi_50k.tiktoken"))
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=codec.ranks, special_tokens={})
    texts = random_texts(1500)
    ids, at = codec.encoder()(texts)
    raw, where = codec.decode(ids, at)
    for i, text in enumerate(texts):
        assert ids[at[i] : at[i + 1]].tolist() == library.encode_ordinary(text), text
        assert raw[where[i] : where[i + 1]].tobytes() == text.encode()


def test_letters_and_numbers_are_those_of_the_libraries():
    import tiktoken
    from tokenizers import pre_tokenizers

    every = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x110000)]))
    classes = textvec.char_classes()
    for pattern, kind in ((r"\p{L}+", textvec.LETTER), (r"\p{N}+", textvec.NUMBER)):
        library = tiktoken.Encoding("one", pat_str=pattern, mergeable_ranks={bytes([i]): i for i in range(256)}, special_tokens={})
        assert bytes(library.encode_ordinary(every)).decode() == "".join(c for c in every if classes[ord(c)] == kind)
    _, cp, offsets = textvec.codepoints([every])
    spans = zip(*(x.tolist() for x in textvec.pretokens(cp, offsets)), strict=True)
    assert [at for _, at in pre_tokenizers.ByteLevel(add_prefix_space=False).pre_tokenize_str(every)] == list(spans)


def test_perfect_hash_is_minimal_and_rejects_strangers():
    keys = np.unique(np.random.default_rng(1).integers(0, 1 << 63, 2000).astype(np.uint64))
    table = bpe_codec.PerfectHash(keys)
    assert sorted(table.order.tolist()) == list(range(len(keys)))
    assert (table.find(keys) == np.arange(len(keys))).all() and (table.find(keys + np.uint64(1)) == -1).sum() >= len(keys) - 1


def test_store_encoder_equals_the_library_and_grammar_round_trips():
    from tokenizers import Tokenizer

    with open(public_vocabulary("byte_bpe_50k.json"), encoding="utf-8") as f:
        vocabulary = f.read()
    library = Tokenizer.from_str(vocabulary)
    library.encode_special_tokens = True
    texts = [*random_texts(500, 2), "a<|endoftext|> b"]
    ids, at = repair_store.library_encoder(vocabulary)(texts)
    for i, text in enumerate(texts):
        assert ids[at[i] : at[i + 1]].tolist() == library.encode(text, add_special_tokens=False).ids
    rng = np.random.default_rng(1)
    for n in (1, 2, 500, 20_000):
        for most in (1, 2, 40):
            values = rng.integers(0, most, n).astype(np.uint32)
            one = repair_store.Shard(repair_store.pack([0], values, np.array([0, n])))
            assert (one.all_ids() == values).all()
            a, b = sorted(rng.integers(0, n + 1, 2).tolist())
            assert (one.ids(a, b) == values[a:b]).all()


def test_prefix_hashes_answer_spans_and_extensions():
    rng = random.Random(3)
    for _ in range(100):
        a, b = ("".join(rng.choice("ab") for _ in range(rng.randint(0, 30))) for _ in range(2))
        left, right = prefix_hash.PrefixHashes([a]), prefix_hash.PrefixHashes(["zz", b])
        i, j = rng.randint(0, len(a)), rng.randint(0, len(b))
        want = 0
        while i + want < len(a) and j + want < len(b) and a[i + want] == b[j + want]:
            want += 1
        got = prefix_hash.common_extension(left, np.array([i]), right, np.array([2 + j]), np.array([min(len(a) - i, len(b) - j)]))
        assert got[0] == want


def test_neighbours_by_brute_force(spark):
    texts = [(i, t) for i, t in enumerate(random_texts(60, 4, 90))] + [(100, None)]
    rows = prefix_hash.neighbour_frame(spark.createDataFrame(texts, "doc_id bigint, text string"), prefix_hash.compared, prefix_hash.FINGERPRINT_COLUMNS).collect()
    order = sorted(((i, t or "") for i, t in texts), reverse=True)
    assert len(rows) == len(order)
    held = {r.doc_id: r for r in rows}
    for (i, t), (k, u) in zip(order, [*order[1:], order[0]], strict=True):
        edited = prefix_hash.half_replaced(t, u)
        r = held[i]
        assert r.n_chars == len(t) and r.edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
        assert abs(r.near_next - prefix_hash.likeness(r.fingerprint, held[k].fingerprint)) < 1e-12
        assert abs(r.near_edited - prefix_hash.likeness(r.fingerprint, r.edited_fingerprint)) < 1e-12


@pytest.mark.parametrize("kind", ["bigint", "string", "date"])
def test_neighbours_by_keys_of_any_type_and_even_ranges(spark, kind):
    import datetime as dt

    texts = random_texts(120, 11, 50)
    keys = {"bigint": lambda i: i * i * i - 500_000, "string": lambda i: f"id-{i % 7}-{i}", "date": lambda i: dt.date(2000, 1, 1) + dt.timedelta(days=i)}[kind]
    rows = [(keys(i), t) for i, t in enumerate(texts)] + [(None, "without")]
    frame = spark.createDataFrame(rows, f"doc_id {kind}, text string").repartition(3)
    got = prefix_hash.neighbour_frame(frame, prefix_hash.compared, prefix_hash.FINGERPRINT_COLUMNS)
    assert got.schema["doc_id"].dataType == frame.schema["doc_id"].dataType
    order = [*sorted((r for r in rows if r[0] is not None), reverse=True), rows[-1]]
    want = {k: hashlib.sha256(prefix_hash.half_replaced(t, u).encode()).hexdigest() for (k, t), (_, u) in zip(order, [*order[1:], order[0]], strict=True)}
    assert {r.doc_id: r.edited_sha256 for r in got.collect()} == want
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "REPARTITION_BY_NUM" in plan or "direct" in plan.lower() or "passthrough" in plan.lower(), plan[:2000]


def test_likeness_is_near_the_dice_value_of_all_spans():
    rng = random.Random(12)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(5))
    errors = []
    for share in (0.0, 0.3, 0.6, 0.9):
        for _ in range(20):
            a = [word() for _ in range(300)]
            b = [w if rng.random() < share ** 0.33 else word() for w in a]
            texts = [" ".join(a), " ".join(b)]
            sets = [{t[i : i + prefix_hash.SPAN] for i in range(len(t) - prefix_hash.SPAN + 1)} for t in texts]
            true = 2 * len(sets[0] & sets[1]) / (len(sets[0]) + len(sets[1]))
            errors.append(prefix_hash.likeness(*prefix_hash.fingerprints(prefix_hash.PrefixHashes(texts))[0]) - true)
    assert abs(np.mean(errors)) < 0.03 and np.std(errors) < 0.12 and max(map(abs, errors)) < 0.35


def test_base_secrets_by_plain_matching():
    assign = re.compile(r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII)
    rng = random.Random(5)
    parts = ["token=", "API_KEY: '", "secret = ", "abcdef12345", "short", "AKIA", "ABCDEFGHIJKLMN", "0123456789abcdef" * 2, " ", "\n", "é", "=", "\U0001f600"]
    for _ in range(400):
        text = "".join(rng.choice(parts) for _ in range(rng.randint(0, 12)))
        want = [("assign", *m.span(2)) for m in assign.finditer(text) if len(m.group(2)) >= 8]
        want += [("access", *m.span()) for m in re.finditer("AKIA[A-Z0-9]+", text) if len(m.group()) >= 16]
        want += [("hex", *m.span()) for m in re.finditer("[0-9a-f]+", text) if len(m.group()) >= 32]
        assert [x[:3] for x in secret_scan.base_spans(text)] == want


def test_secret_digest_lists_whole_matches(spark):
    hexes = "0123456789abcdef" * 2
    texts = [f"see api_key: '{hexes}' and AKIAABCDEFGHIJKL", f"{hexes} token=short TOKEN=abcdefgh", None]
    want = ["assign:4:46,hex:14:46,access:52:68", "hex:0:32,assign:45:59", ""]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    rows = sorted(secret_scan.span_digest(secret_scan.scan_frame(docs)).collect())
    assert [r.spans for r in rows] == want
    assert [r.base_sha256 for r in rows] == [hashlib.sha256(w.encode()).hexdigest() for w in want]
    assert [(r.n_assign, r.n_access, r.n_hex) for r in rows] == [(1, 1, 1), (1, 0, 1), (0, 0, 0)]


def test_novel_secret_is_found_and_prose_is_not():
    novelty = secret_scan.Novelty()
    text = "Authorization bearer of the service: Zk3Jq9XvR2mT7pLw0sBnQ8 in the session file"
    found = secret_scan.scan(text, novelty)
    assert [x.kind for x in found] == ["novel"] and text[found[0].start : found[0].end] == "Zk3Jq9XvR2mT7pLw0sBnQ8"
    assert secret_scan.scan("the key abcdefghijklmnopqrstuvwxyz0123456789 and nothing else", novelty) == []
    assert "<novel>" in secret_scan.redact(text, found)


def luhn(number):
    return sum(sum(divmod(int(c) * (1 + i % 2), 10)) for i, c in enumerate(reversed(number))) % 10 == 0


def test_pseudonyms_keep_format_and_validity(spark):
    rows = [
        (1, "card 4111 1111 1111 1111 again 4111111111111111"), (2, "call +1 (768) 555-9731 on 2024-02-29 or 31/12/1999"), (3, "ssn 123-45-6789 ip 184.203.162.191 no 999.1.1.1"),
        (4, "mail nohe.27@mail6.example.com"), (5, "iban DE89 3704 0044 0532 0130 00"), (6, None), (7, ""), (8, "nothing here, version 3.0, 12 pieces"), (9, "date 2023-02-30 is none"),
    ]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    out = {r.doc_id: r for r in pii_feistel.pseudonymise(df, "k1").collect()}
    assert out[6].text is None and out[7].text == "" and out[8].text == rows[7][1] and out[9].text == rows[8][1]
    a, b = re.fullmatch(r"card (\d{4} \d{4} \d{4} \d{4}) again (\d{16})", out[1].text).groups()
    assert a.replace(" ", "") == b != "4111111111111111" and luhn(b)
    phone, one, two = re.fullmatch(r"call (\+1 \(\d{3}\) \d{3}-\d{4}) on (\d{4}-\d\d-\d\d) or (\d\d/\d\d/\d{4})", out[2].text).groups()
    import datetime as dt

    assert phone != "+1 (768) 555-9731" and dt.date.fromisoformat(one) and dt.datetime.strptime(two, "%d/%m/%Y")
    ip = re.fullmatch(r"ssn \d{3}-\d\d-\d{4} ip (\S+) no 999.1.1.1", out[3].text).group(1)
    assert all(int(x) <= 255 for x in ip.split(".")) and ip != "184.203.162.191"
    assert re.fullmatch(r"mail [a-z]{4}\.\d\d@mail6.example.com", out[4].text) and out[4].text != rows[3][1]
    iban = out[5].text[5:].replace(" ", "")
    assert iban.startswith("DE") and int("".join(str(int(c, 36)) for c in iban[4:] + iban[:4])) % 97 == 1
    assert pii_feistel.pseudonymise(df, "k2").where("doc_id = 1").first().text != out[1].text


def test_feistel_is_a_permutation(spark):
    from pyspark.sql import functions as F

    new = pii_feistel.feistel(F.col("id"), F.lit(17), F.lit(6), F.lit("key"), F.lit("t"))
    back = pii_feistel.feistel(F.col("new"), F.lit(17), F.lit(6), F.lit("key"), F.lit("t"), inverse=True)
    rows = spark.range(102).withColumn("new", new).withColumn("back", back).collect()
    assert sorted(r.new for r in rows) == list(range(102)) and all(r.back == r.id for r in rows)


def test_contamination_by_brute_force(spark):
    rng = random.Random(6)
    word = lambda: rng.choice(["a", "b", "É", "x1"])
    docs = [(i, " ".join(word() for _ in range(rng.randint(0, 60)))) for i in range(60)] + [(90, None), (91, "A-b,É x1")]
    items = [(i, " ".join(word() for _ in range(rng.choice([2, 5, 9, 10, 12])))) for i in range(12)] + [(50, None), (51, "!!"), (None, "a b")]
    found = decontam.contamination(spark.createDataFrame(docs, "doc_id bigint, text string"), spark.createDataFrame(items, "item_id bigint, text string"), block_bytes=200)
    got = {r.doc_id: r for r in decontam.contamination_digest(found).collect()}
    split = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m.group().lower(), t or ""))
    for i, text in docs:
        words, hit, ids = split(text), set(), set()
        for item, body in items:
            own = split(body)
            for k in range(max(1, len(own) - 9) if own and item is not None else 0):
                window = own[k : k + 10]
                for s in range(len(words) - len(window) + 1):
                    if words[s : s + len(window)] == window:
                        hit.update(range(s, s + len(window)))
                        ids.add(str(item))
        r = got[i]
        assert (r.n_words, r.n_hit, r.n_items, r.items_sha256) == (len(words), len(hit), len(ids), decontam.item_digest(list(ids)))


@pytest.mark.parametrize("whole, tile, width, percent", [(64, 256, 3, 90), (4, 8, 3, 90), (64, 256, 5, 80), (4, 8, 5, 80)])
def test_components_by_brute_force(spark, monkeypatch, whole, tile, width, percent):
    monkeypatch.setattr(ngram_join, "WHOLE_BLOCK", whole)
    monkeypatch.setattr(ngram_join, "TILE", tile)
    rng = random.Random(3)
    docs = []
    for i in range(60):
        words = [f"w{k}" for k in range(150)]
        for _ in range(rng.randint(0, 6)):
            words[rng.randrange(150)] = f"x{rng.randrange(10**6)}"
        docs.append((i, " ".join(words)))
    docs += [(i, " ".join(rng.choice("abc") for _ in range(rng.randint(0, 12)))) for i in range(60, 90)]
    docs += [(90, None), (91, ""), (92, " "), (93, docs[5][1])]
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.jaccard_components(spark.createDataFrame(docs, "doc_id bigint, text string"), width, percent).collect()}
    sets = {}
    for i, t in docs:
        words = (t or "").split()
        sets[i] = {tuple(words[k : k + width]) for k in range(len(words) - width + 1)} if len(words) >= width else {tuple(words)} if words else set()
    parent = {i: i for i, _ in docs}

    def root(x):
        return x if parent[x] == x else root(parent[x])

    for a in sets:
        for b in sets:
            both = len(sets[a] & sets[b])
            if a < b and sets[a] and sets[b] and 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
                x, y = sorted((root(a), root(b)))
                parent[y] = x
    assert got == {i: (len(sets[i]), root(i)) for i, _ in docs}


@pytest.mark.parametrize("width", [1, 3, 5, 9])
def test_shingles_of_few_words(width):
    for n in range(12):
        (got,) = ngram_join.shingle_sets([" ".join(f"w{i}" for i in range(n))], width)
        assert len(got) == (max(1, n - width + 1) if n else 0)


def test_toxicity_and_quality_learn():
    rng = random.Random(7)
    plain = lambda: ". ".join(" ".join(rng.choice(["the", "of", "and", "house", "tree"]) for _ in range(6)) for _ in range(5))
    texts = [plain() + (". you vile brute." if i % 4 == 0 else ".") for i in range(300)]
    labels = [int(i % 4 == 0) for i in range(300)]
    names = sorted(toxicity_mil.document_counts(texts))
    index = {f: i for i, f in enumerate(names)}
    model = toxicity_mil.fit_encoded(names, [toxicity_mil.encoded(t, index) for t in texts], labels)
    spans = model.spans(texts[0], {})
    assert model.score(spans) > 0.5 > model.score(model.spans(texts[1], {})) and "vile" in texts[0][slice(*max(spans, key=lambda s: s[2])[:2])]
    assert model.score(model.spans("", {})) == 0.0
    x = quality_gam.text_features([t if i % 3 else t.upper().replace(" ", "!! ") for i, t in enumerate(texts)])
    y = np.array([float(i % 3 > 0) for i in range(300)])
    fitted = quality_gam.fit(x[:200], y[:200])
    assert ((fitted.scores(x[200:]) >= 0.3) == (y[200:] == 1)).mean() > 0.97
    assert 0 <= quality_gam.fit(x[:5], np.ones(5)).scores(quality_gam.text_features([""]))[0] <= 1


def test_chunks_cover_long_texts():
    texts = ["a" * 10, "", "b" * 50, "c"]
    assert [texts[a:b] for a, b in textvec.chunked(texts, 20)] == [["a" * 10, ""], ["b" * 50], ["c"]]
    assert base64.b64decode(b"YQ==") in bpe_codec.read_ranks(b"YQ== 0\n")


def test_ibans_end_where_they_are_valid(spark):
    rows = [
        (1, "ES9121000418450200051332 EUR 50"), (2, "ES91 2100 0418 4502 0005 1332 12 times"), (3, "ref ID42 4111 1111 1111 1111"), (4, "to ES9121000418450200051332."),
        (5, "NO93 8601 1117 947 AND DE89 3704 0044 0532 0130 00 ES9121000418450200051332@mail.example.com"), (6, "AB12 CDEF 0123 4567 call 555-867-5309"),
    ]
    out = {r.doc_id: r for r in pii_feistel.pseudonymise(spark.createDataFrame(rows, "doc_id bigint, text string"), "k1").collect()}
    one = re.fullmatch(r"(ES\d{22}) EUR 50", out[1].text).group(1)
    assert one != "ES9121000418450200051332" and int("".join(str(int(c, 36)) for c in one[4:] + one[:4])) % 97 == 1
    assert re.fullmatch(r"(ES\d\d(?: \d{4}){5}) 12 times", out[2].text).group(1).replace(" ", "") == one and out[4].text == f"to {one}."
    assert out[3].n_card == 1 and luhn(re.fullmatch(r"ref ID42 (\d{4}(?: \d{4}){3})", out[3].text).group(1).replace(" ", "")) and "4111" not in out[3].text
    assert (out[5].n_iban, out[5].n_email) == (2, 1) and "8601 1117 947" not in out[5].text and "0532 0130" not in out[5].text
    assert (out[6].n_iban, out[6].n_phone) == (0, 1) and out[6].text.startswith("AB12 CDEF 0123 4567 call ")


def test_cards_end_where_their_check_digit_is_right(spark):
    rows = [
        (1, "card 4111111111111111."), (2, "card 4111 1111 1111 1111 12/25"), (3, "4111111111111111 123"), (4, "n 7 4111-1111-1111-1111-12"), (5, "no 4111 1111 1111 1112"),
        (6, "id 1234567890123456 x"), (7, "41111111111111112345678"),
    ]
    out = {r.doc_id: r for r in pii_feistel.pseudonymise(spark.createDataFrame(rows, "doc_id bigint, text string"), "k1").collect()}
    one = re.fullmatch(r"card (\d{16})\.", out[1].text).group(1)
    assert one != "4111111111111111" and luhn(one)
    assert re.fullmatch(r"card (\d{4}(?: \d{4}){3}) 12/25", out[2].text).group(1).replace(" ", "") == one and out[3].text == f"{one} 123"
    assert re.fullmatch(r"n 7 (\d{4}(?:-\d{4}){3})-12", out[4].text).group(1).replace("-", "") == one
    assert out[5].n_card == 0 and (out[6].text, out[7].text) == (rows[5][1], rows[6][1])


def test_phones_stay_linked_however_they_are_written(spark):
    rows = [
        (1, "+1 (768) 555-9731 or +17685559731 or 768-555-9731"), (2, "(768) 555-9731"), (3, "+49 30 1234 5678"), (4, "+493012345678"), (5, "+352 621 123 456"), (6, "+352621123456"),
        (7, "Mail Ann.Lee7@Example.org or ann.lee7@Example.org"), (8, "order 1234567890123456 stays"),
    ]
    frame = spark.createDataFrame(rows, "doc_id bigint, text string").selectExpr("*", "'x' AS n_email", "5 AS __found", "6 AS n_pii")
    found = pii_feistel.pseudonymise(frame, "k1")
    assert found.columns[:5] == ["doc_id", "text", "n_email", "__found", "n_pii"] and "n_pii_" in found.columns
    out = {r.doc_id: r for r in found.collect()}
    only = lambda t: re.sub(r"\D", "", t)
    a, b, c = out[1].text.split(" or ")
    assert only(a) == only(b) and only(a) == "1" + only(c) != "17685559731" and only(out[2].text) == only(c) and a.startswith("+1 (")
    assert only(out[3].text) == only(out[4].text) != "493012345678" and out[3].text.startswith("+49 ")
    assert only(out[5].text) == only(out[6].text) != "352621123456" and out[5].text.startswith("+352 ")
    one, two = re.fullmatch(r"Mail ([A-Z][a-z]{2}\.[A-Z][a-z]{2}\d@Example.org) or ([a-z]{3}\.[a-z]{3}\d@Example.org)", out[7].text).groups()
    assert one.lower() == two.lower() != "ann.lee7@example.org" and out[8].text == rows[7][1]
    assert out[1].n_email == "x" and out[7].n_email_ == 2 and out[1].n_pii_ == 3


def valid_cut(found, valid, usual):
    """The valid strings among the cuts of what matched, those to be tried first in front."""
    cuts = {m[:n] for m in found for n in range(1, len(m) + 1) if m[n - 1].isalnum() and not (n < len(m) and m[n].isalnum())}
    return sorted(filter(valid, cuts), key=lambda x: (not usual(x), -len(x), x))


def test_pseudonyms_of_whole_texts_by_brute_force(spark, sf_dir):
    """Matches found again in plain Python: all else is unchanged, formats and checks hold, equal values have equal pseudonyms and others have others."""
    iban_ok = lambda x: int("".join(str(int(c, 36)) for c in x.replace(" ", "")[4:] + x.replace(" ", "")[:4])) % 97 == 1
    digits = lambda x: re.sub(r"\D", "", x)
    rules = {
        "iban": (lambda x: re.fullmatch(pii_feistel.PATTERNS["iban"], x) and iban_ok(x), lambda x: pii_feistel.IBAN_LENGTHS.get(x[:2]) == len(x.replace(" ", ""))),
        "card": (lambda x: re.fullmatch(pii_feistel.PATTERNS["card"], x) and luhn(digits(x)), lambda x: True),
    }
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    extra = [(10_000 + i, t) for i, t in enumerate(["a 4111 1111 1111 1111 b +1 (768) 555-9731", "4111111111111111, +17685559731; x@y.org X@y.org", "DE89370400440532013000 on 2024-02-29", "DE89 3704 0044 0532 0130 00 on 29.02.2024", None, ""])]
    docs = docs.unionByName(spark.createDataFrame(extra, "doc_id bigint, text string"))
    new = {r.doc_id: r for r in pii_feistel.pseudonymise(docs, "k").collect()}
    pseudonym, many = {}, 0
    for r in docs.collect():
        text, out = r.text, new[r.doc_id].text
        if not text:
            assert out == text
            continue
        strings = {kind: valid_cut([m for m in re.findall(pii_feistel.CHECKED[kind][2], text, re.ASCII)], *rules[kind]) for kind in rules}
        parts = []
        for kind, pattern in pii_feistel.PATTERNS.items():
            if kind in rules:
                before, after, _ = pii_feistel.CHECKED[kind]
                pattern = f"{before}(?:{'|'.join(strings[kind])}){after}" if strings[kind] else "(?!)"
            parts.append(f"(?P<{kind}>{pattern})")
        at = shift = 0
        for m in re.finditer("|".join(parts), text, re.ASCII):
            s, e = m.span()
            assert out[at + shift : s + shift] == text[at:s]
            got, at = out[s + shift : e + shift], e
            if m.lastgroup == "ip":  # addresses may change their length
                got = re.match(r"[0-9]+(?:\.[0-9]+){3}", out[s + shift :]).group()
                shift += len(got) - (e - s)
            assert m.lastgroup == "ip" or re.sub(r"[0-9]", "0", re.sub("[a-z]", "a", re.sub("[A-Z]", "A", got))) == re.sub(r"[0-9]", "0", re.sub("[a-z]", "a", re.sub("[A-Z]", "A", m.group())))
            kind, many = m.lastgroup, many + 1
            old_value, new_value = (re.sub(r"[ ()-]|(?<=\d)\.(?=\d)", "", x).lower() if kind in ("iban", "card", "phone", "ssn", "email") else x for x in (m.group(), got))
            if kind == "email":
                old_value, new_value = m.group().lower(), got.lower()
            assert pseudonym.setdefault((kind, old_value), new_value) == new_value
            if kind == "iban":
                assert iban_ok(got)
            if kind == "card":
                assert luhn(digits(got))
            if kind == "ip" and all(int(x) <= 255 for x in m.group().split(".")):
                assert all(int(x) <= 255 for x in got.split("."))
        assert out[at + shift :] == text[at:]
    assert many > 20
    for kind in pii_feistel.PATTERNS:
        values = [(o, n) for (k, o), n in pseudonym.items() if k == kind]
        assert len({n for _, n in values}) == len({o for o, _ in values})


def test_repeated_and_one_class_secrets_are_found():
    novelty = secret_scan.Novelty()
    rng = random.Random(8)
    prose = "the meeting of the house was long and the people of the town talked about trees and rivers until the evening came "
    for alphabet in ("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789", "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ"):
        for _ in range(20):
            own = "".join(rng.choice(alphabet) for _ in range(32))
            for text in (f"{prose}the key {own} {prose}", f"{prose}the key {own} {prose}the key {own} {prose}", f"{prose}the key id={own} {prose}the key {own} {prose}", f"the key {own}\nthe key {own}\n" * 2):
                found = secret_scan.scan(text, novelty)
                assert len(found) == text.count(own) and own not in secret_scan.redact(text, found)
    assert secret_scan.without("xabcx abc", "abc", 3, 9, 0, 9) == "x " and secret_scan.without("xabcx abc", "abc", 0, 7, 0, 9) == "xx "
    assert secret_scan.scan(f"{prose}the key ======================== and {prose}", novelty) == []


def test_store_takes_added_tokens_as_the_library_does(spark, tmp_path):
    import zlib

    from tokenizers import Tokenizer

    with open(public_vocabulary("byte_bpe_50k.json"), encoding="utf-8") as f:
        vocabulary = f.read()
    library = Tokenizer.from_str(vocabulary)
    texts = [*random_texts(40, 9), "a<|endoftext|> b", "<|endoftext|>", "<|endoftext|><|endoftext|>  x's\n<|endoftext|", "after <|endoftext |>", "é <|endoftext|>\U0001f600"]
    path = str(tmp_path / "store")
    repair_store.write_store(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string"), vocabulary, path, files=2)
    got = {r.doc_id: r for r in repair_store.decoded(repair_store.read_store(spark, path), "doc_id", repair_store.with_checksums, "n_tokens bigint, ids_crc32 bigint").collect()}
    start = 0
    for i, text in enumerate(texts):
        ids = [*library.encode(text, add_special_tokens=False).ids, repair_store.END]
        assert (got[i].start, got[i].n_tokens, got[i].ids_crc32) == (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())), text
        start += len(ids)


def test_grammar_goes_on_until_no_pair_is_frequent():
    ids = np.tile(np.arange(1000, dtype=np.uint32), 200)
    rules, lengths, symbols = repair_store.compress(ids)
    assert (repair_store.expand(1000, rules, lengths, symbols) == ids).all()
    assert len(symbols) < 2 * repair_store.LEAST and lengths.max() > 64


def test_window_index_is_bounded_and_blocks_agree(spark):
    rng = random.Random(13)
    for vocabulary, size in ((["a", "b"], 400), ([f"w{i}" for i in range(5000)], 300), (["\u00e9" * 5, "long" * 30], 50)):
        items = [(f"i{k}", " ".join(rng.choice(vocabulary) for _ in range(rng.choice([1, 3, 10, 30, size])))) for k in range(200)]
        index = decontam.WindowIndex(items, lambda words: np.zeros(len(words), np.int64))
        assert index.nbytes <= decontam.INDEX_FACTOR * max(1024, sum(len(t.encode()) for _, t in items))
    words = [f"w{i}" for i in range(300)]
    items = spark.createDataFrame([(f"i{k}", " ".join(rng.choice(words) for _ in range(30))) for k in range(50)], "item_id string, text string")
    texts = [r.text for r in items.collect()]
    docs = spark.createDataFrame([(i, f"before {texts[i % 50][20:120]} after" if i % 2 else "nothing of them") for i in range(60)] + [(None, texts[3]), (None, "clean")], "doc_id bigint, text string")
    one, many = (sorted(map(tuple, decontam.contamination_digest(decontam.contamination(docs, items, block_bytes=b)).collect()), key=str) for b in (1 << 20, 500))
    assert one == many and sum(r[2] > 0 for r in one) > 20
    left = decontam.cleaned(docs, items).collect()
    assert sum(r.doc_id is None for r in left) == 1 and len(left) == sum(r[2] == 0 for r in one)


def test_rows_without_an_id_and_with_one_id_are_judged_by_their_own_text(spark):
    model = toxicity_mil.Model({"vile": 20.0}, -6.0)
    docs = spark.createDataFrame([(1, "fine", 1), (1, "vile brute", 2), (None, "vile", 3), (None, "good", 4), (None, None, 5), (2, "", 6)], "doc_id bigint, text string, other int")
    assert sorted(r.other for r in toxicity_mil.without_toxic(docs, model).collect()) == [1, 4, 5, 6]
    found = ngram_join.jaccard_components(docs.withColumn("text", F.lit("a b c d e f")))
    assert {(r.doc_id, r.component_id) for r in found.collect()} == {(1, 1), (2, 1), (None, None)}
    assert sorted(r.other for r in ngram_join.one_of_each(docs, found).collect()) == [1, 2, 3, 4, 5]


def test_large_group_that_does_not_link(spark):
    """Rows that share a passage and yet do not link, in chains: all in one group, none in one component but the planted ones."""
    rng = random.Random(14)
    base = [f"b{i}" for i in range(60)]
    docs = []
    for i in range(1200):
        own = [f"u{i}-{j}" for j in range(9)]
        docs.append((i, " ".join([*base[i % 3 :], *own])))
    docs += [(5000 + i, docs[i][1] + " end") for i in range(0, 1200, 100)]
    rng.shuffle(docs)
    got = {r.doc_id: r.component_id for r in ngram_join.jaccard_components(spark.createDataFrame(docs, "doc_id bigint, text string"), 1, 90).collect()}
    assert got == {i: i - 5000 if i >= 5000 else i for i, _ in docs}


@pytest.mark.parametrize("target", ["toxic", "quality"])
def test_held_out_labels(spark, target):
    """Precision and recall on rows that the fit has not seen."""
    folder = "/root/testdata/sf0.1" if target == "toxic" else "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{folder}/documents.parquet"), spark.read.parquet(f"{folder}/labels.parquet")
    held = docs.join(labels.where(labelled.fold(F.col("doc_id")) == 0).select("doc_id", F.col(target).alias("y")).where("y IS NOT NULL"), "doc_id")
    if target == "toxic":
        scored = toxicity_mil.toxicity_digest(toxicity_mil.score_frame(held, toxicity_mil.fit_frame(docs, labels)))
    else:
        scored = quality_gam.quality_digest(quality_gam.score_frame(held, quality_gam.fit_frame(docs, labels)))
    rows = scored.join(held.select("doc_id", "y"), "doc_id").collect()
    hit = sum(r.predicted == r.y == 1 for r in rows)
    recall, precision = hit / sum(r.y for r in rows), hit / sum(r.predicted for r in rows)
    assert recall >= 0.9 and precision >= 0.95, (recall, precision, len(rows))


def test_tiles_hold_few_columns_and_lose_no_link(spark, monkeypatch):
    """A group of rows that do not link to its center is cut by its columns too, and keeps its components."""
    rng = random.Random(8)
    words = [f"w{i}" for i in range(4000)]
    common = " ".join(rng.sample(words, 120))
    texts = [f"{common} {' '.join(rng.sample(words, 60 + i % 3))}" for i in range(150)]
    texts += [t + " end" for t in texts[::5]]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    whole = sorted(ngram_join.jaccard_components(docs).collect())
    cut = spark.createDataFrame([(True, 5000), (True, 7000), (False, 90000)], "own boolean, n int").select(ngram_join._tiles(F.col("own")).alias("t")).first().t
    assert cut == 1
    monkeypatch.setattr(ngram_join, "TILE_COLUMNS", 1000)
    assert spark.createDataFrame([(True, 5000), (True, 7000), (False, 90000)], "own boolean, n int").select(ngram_join._tiles(F.col("own")).alias("t")).first().t == 12
    monkeypatch.setattr(ngram_join, "WHOLE_BLOCK", 16)
    assert sorted(ngram_join.jaccard_components(docs).collect()) == whole
    assert sum(r.component_id != r.doc_id for r in whole) == 30


@pytest.mark.parametrize("rows, every", [(40, 1), (35, 5)])
def test_rows_that_share_a_few_columns_make_no_large_group(spark, monkeypatch, rows, every):
    """Columns common over all rows, though in no batch twice (every = 1), are chosen last; rows that share two
    columns too rare for that (every = 5) can link only over small blocks. Near copies are found all the same."""
    large, held = [], ngram_join._large_blocks
    monkeypatch.setattr(ngram_join, "_large_blocks", lambda blocks, *rest: large.append(blocks.count()) or held(blocks, *rest))
    monkeypatch.setattr(ngram_join, "WHOLE_BLOCK", 3)
    docs = []
    for i in range(rows):
        shared = ["of", "the", "and"] if every == 1 else [f"of{i // every}", f"the{i // every}"]
        docs.append((i, " ".join([*shared, *(f"w{i}x{k}" for k in range(37))])))
    docs += [(100 + i, f"{docs[i][1]} end{i}") for i in range(0, rows, 10)]
    frame = spark.createDataFrame(spark.sparkContext.parallelize(docs, len(docs)), "doc_id bigint, text string")
    got = {r.doc_id: r.component_id for r in ngram_join.jaccard_components(frame, 1, 90).collect()}
    assert got == {i: i % 100 for i, _ in docs}
    assert large == [0]
