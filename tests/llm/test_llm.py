"""Edge cases and brute force for the training-data operators."""

from __future__ import annotations

import hashlib
import random
import re
import unicodedata
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import twin
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

import corpus_pipeline
from segseek.llm import boosting, fingerprints, html_extract, minhash, mixing, pii, quality, queries, sp_codec, token_store, topk, toxicity

SF = "/root/testdata/sf0.001"
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, fingerprint string, ids string"
BASE = "one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen sixteen seventeen eighteen nineteen twenty "
ROWS = [
    (1, None, None, None, None), (2, "", "en", "a", 0), (3, " \n\t ", "en", "a", 4), (4, "Hello, World", "en", "b", 12), (4, "Hello, World", "en", "b", 12),
    (5, "hello,  world\n", "de", None, 14), (6, BASE * 4, "en", "a", 1), (7, BASE * 4 + "extra", "en", "a", 1), (8, "Ünïcödé ﬁ 日本 😀 \x1c x" * 5, "fr", "c", 1),
    (None, "no id", "en", "a", 5), (9, "word " * 30_000, "en", "a", 150_000), (10, "call +1 (555) 555-2485 or a.b@c.org", "en", "b", 3),
]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(*r, "clash", "clash") for r in ROWS], SCHEMA).cache()


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(4, 1, 0), (4, 0, 1), (6, 0, 1), (None, 1, 1), (7, None, None), (2, 1, 0), (10, 1, 0), (9, 0, 1)], "doc_id long, quality int, toxic int")


def by_id(df, *columns):
    out = defaultdict(list)
    for r in df.collect():
        out[r["doc_id"]].append(tuple(r[c] for c in columns))
    return out


def test_fingerprints(spark, docs):
    made = fingerprints.fingerprints(docs)
    got = by_id(made, "fingerprint")
    assert got[4][0] == got[4][1] == got[5][0] and got[1] == got[2] == got[3] and got[6] != got[7]
    seed = lambda b, s=42: xxhash.xxh64(b, seed=s).intdigest()
    canon = b"hello, world"
    assert got[4][0][0] == f"{seed(canon):016x}{seed(canon, seed(fingerprints.SECOND_SEED.encode())):016x}"
    weak = by_id(fingerprints.fingerprints(docs, lambda c: F.substring(c, 1, 1)), "fingerprint")
    assert weak[4][0] == weak[5][0] != weak[6][0] != weak[7][0]  # collisions are told apart by bytes
    assert fingerprints.fingerprints(docs.limit(0)).count() == 0


@pytest.mark.parametrize("bucket", [1, 3, 1000])
def test_next_document(spark, docs, bucket):
    rows = sorted(((r[0] if r[0] is not None else -(10**9), r[1] or "") for r in ROWS))
    want = Counter((a, b) for (_, a), (_, b) in zip(rows, rows[1:] + rows[:1], strict=True))
    got = fingerprints.with_next(docs, bucket).select("text", "next_text").collect()
    assert Counter(tuple(r) for r in got) == want


def test_edited_fingerprints(spark):
    table = spark.read.parquet(f"{SF}/documents.parquet")
    got = {r["doc_id"]: r for r in fingerprints.edited_fingerprints(table).collect()}
    rows = sorted((r["doc_id"], r["text"]) for r in table.collect())
    for (i, a), (_, b) in zip(rows, rows[1:] + rows[:1], strict=True):
        h = len(a) // 2
        edited = a[: len(a) - h] + b[:h]
        canon = [" ".join(unicodedata.normalize("NFKC", t).casefold().split()) for t in (a, edited, b)]
        hashes = [f"{xxhash.xxh64(c.encode(), seed=42).intdigest():016x}" for c in canon]
        assert got[i]["fingerprint"][:16] == hashes[0] and got[i]["edited_fingerprint"][:16] == hashes[1]
        assert (got[i]["near_edited"], got[i]["near_next"]) == (float(canon[0] == canon[1]), float(canon[0] == canon[2]))
        assert got[i]["edited_sha256"] == hashlib.sha256((a[: len(a) - h] + b[:h]).encode()).hexdigest() and got[i]["n_chars"] == len(a)
    assert fingerprints.edited_fingerprints(table.limit(0)).count() == 0


def test_next_document_with_one_far_id(spark):
    rows = spark.range(3000).selectExpr("id as doc_id", "concat('text ', id) as text").union(spark.createDataFrame([(2**62, "far")], "doc_id long, text string"))
    ids = [(k, 0) for k in range(0, 3000, 100)]
    places = rows.select(fingerprints.place(F.struct(F.col("doc_id").alias("d"), F.lit(1).cast("long").alias("h")), ids).alias("p")).groupBy("p").count().collect()
    assert len(places) == 30 and max(r["count"] for r in places) == 101
    got = fingerprints.with_next(rows, 500).orderBy("doc_id").collect()
    assert [r["next_text"] for r in got] == [r["text"] for r in got[1:]] + ["text 0"]


def test_mixing(spark, docs):
    rows = mixing.decisions(docs).collect()
    assert len(rows) == len(ROWS) and {r["source"] for r in rows} == {"", "a", "b", "c"}
    assert all(r["copies"] >= 0 for r in rows)
    whole = mixing.mixed(docs)
    assert whole.columns == docs.columns and whole.count() == sum(r["copies"] for r in rows)
    assert mixing.decisions(docs.limit(0)).count() == 0 and mixing.mixed(docs.limit(0)).count() == 0
    totals = spark.createDataFrame([("a", 1000, 10), ("b", 10, 1), ("c", 0, 3)], "source string, tokens long, n_rows long")
    w = {r["source"]: r for r in mixing.weights(totals, mixing.MixConfig(entropy_gain=1.0, max_repeat=4.0)).collect()}
    assert w["c"]["weight"] == 0 and w["b"]["epochs"] == pytest.approx(4.0, abs=1e-6) and w["a"]["weight"] + w["b"]["weight"] == pytest.approx(1)


def naive_components(rows, k, percent):
    sets = []
    for _, t in rows:
        w = (t or "").encode().lower().split()
        n = min(k, len(w))
        sets.append({tuple(w[j : j + n]) for j in range(len(w) - n + 1)} if w else set())
    parent = {i: i for i, _ in rows}

    def top(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(rows)):
        for b in range(a):
            n = len(sets[a] & sets[b])
            if n and 100 * n >= percent * (len(sets[a]) + len(sets[b]) - n):
                x, y = sorted((top(rows[a][0]), top(rows[b][0])))
                parent[y] = x
    return {i: (len(s), top(i)) for (i, _), s in zip(rows, sets, strict=True)}


def test_minhash_edges(spark, docs):
    got = by_id(minhash.near_duplicates(docs), "n_shingles", "component_id", "kept")
    assert got[1] == [(0, 1, True)] and got[2] == [(0, 2, True)] and got[3] == [(0, 3, True)]
    assert got[4] == [(1, 4, True)] * 2 and got[5] == [(1, 4, False)] and got[7][0][1:] == (6, False)
    assert got[None][0][1:] == (None, True) and got[9] == [(1, 9, True)]
    kept = minhash.deduplicated(docs)
    assert kept.columns == docs.columns and kept.count() == len(ROWS) - 3
    assert minhash.near_duplicates(docs.limit(0)).count() == 0


def test_minhash_chains_over_tiles(spark):
    rng = np.random.default_rng(0)
    words = [f"w{i}" for i in range(400)]
    rows = []
    for i in range(90):  # texts that drift, so that neighbours are linked and ends are not
        rows.append((i, " ".join(words)))
        for _ in range(int(rng.integers(0, 12))):
            words[int(rng.integers(0, 400))] = f"n{i}_{int(rng.integers(0, 10**6))}"
    df = spark.createDataFrame(rows, "doc_id long, text string")
    cfg = minhash.MinHashConfig(words=4)
    reps = minhash.sketches(df, cfg).filter("n_shingles > 0").selectExpr("doc_id as rep", "n_shingles", "s1", "s2", "bands", "sig")
    edges = minhash.links(df, reps, cfg, tile=7)
    comp = {r["node"]: r["component"] for r in minhash.components(edges).collect()}
    want = naive_components(rows, 4, 80)
    assert {i: comp.get(i, i) for i, _ in rows} == {i: c for i, (_, c) in want.items()}


def test_minhash_rows_that_share_an_id(spark):
    """They are one document, linked with what any of its texts is linked with, in whatever order the rows come."""
    a, b = BASE * 2, BASE.replace("t", "q") * 2
    rows = [(1, a), (1, b), (2, a + "extra"), (3, b), (4, BASE.upper().replace("E", "z")), (0, b)]
    for order in (rows, rows[::-1]):
        got = by_id(minhash.near_duplicates(spark.createDataFrame(order, "doc_id long, text string")), "component_id")
        assert {i: {c for (c,) in x} for i, x in got.items()} == {0: {0}, 1: {0}, 2: {0}, 3: {0}, 4: {4}}


def test_heavy_keys_are_dealt_to_several_tasks(spark, monkeypatch):
    monkeypatch.setattr(minhash, "HEAVY", 4)
    star = spark.createDataFrame([(k, 0) for k in range(1, 60)] + [(100, 101)], "a long, b long")
    assert {(r["node"], r["component"]) for r in minhash.components(star).collect()} == {(k, 0) for k in range(60)} | {(100, 100), (101, 100)}
    side = spark.createDataFrame([(0, 5, 59)], "b long, m long, n long")
    assert minhash.spread_join(star, side, "b", "n").count() == 59


@settings(max_examples=8, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 12), st.integers(0, 12)), min_size=1, max_size=14))
def test_components(spark, pairs):
    got = {r["node"]: r["component"] for r in minhash.components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    parent = {i: i for p in pairs for i in p}
    for _ in pairs:
        for a, b in pairs:
            parent[a] = parent[b] = min(parent[a], parent[b])
    assert got == {i: c for i, c in parent.items() if any(i in p and p[0] != p[1] for p in pairs)}


def test_topk_edges(spark):
    rows = [(0, [1.0, 0.5]), (20, [1.0, 0.5]), (1, [float("nan"), 1.0]), (2, None), (3, [1.0, None]), (4, [1.0, 0.5]), (5, [0.1]), (6, [-1.0, 0.01]), (None, [1.0, 1.0]), (4, [1.0, 0.5]), (8, [])]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = [tuple(r) for r in topk.top_k(v, v.filter("vec_id % 20 = 0"), k=3).orderBy("query_id", "rank").collect()]
    s = 64 * 64 + 32 * 32
    assert got == [(0, 1, 4, s), (0, 2, 4, s), (0, 3, 20, s), (20, 1, 0, s), (20, 2, 4, s), (20, 3, 4, s)]
    assert topk.top_k(v.limit(0), v.limit(0)).count() == 0


def test_topk_over_a_grid_of_cells(spark, monkeypatch):
    """Many shards and blocks of unlike lengths, repeated queries, and values beyond exact doubles, against brute force."""
    monkeypatch.setattr(topk, "SHARD_ROWS", 7)
    monkeypatch.setattr(topk, "BLOCK_ROWS", 3)
    rng = np.random.default_rng(2)
    rows = [(i, rng.normal(size=3 + i % 2).round(1).tolist()) for i in range(160)] + [(400, [1e7, -1e7, 1e7]), (401, [1e7, 1e7, 1e7])]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    q = v.filter("vec_id % 20 = 0")
    got = sorted(tuple(r) for r in topk.top_k(v, q.union(q), k=5, cell=2).collect())
    whole = {i: [int(np.floor(64 * x)) for x in e] for i, e in rows}
    want = []
    for i, e in whole.items():
        if i % 20 == 0:
            scored = sorted((-sum(a * b for a, b in zip(e, o, strict=True)), j) for j, o in whole.items() if j != i and len(o) == len(e))[:5]
            want += [(i, r, j, -s) for r, (s, j) in enumerate(scored, 1)]
    assert got == sorted(want)


@settings(max_examples=60, deadline=None)
@given(st.sets(st.integers(-(2**62), 2**62), max_size=300))
def test_perfect_hash(keys):
    keys = np.array(sorted(keys), np.int64)
    slots = token_store.PerfectHash.build(keys).slots(keys)
    assert sorted(slots) == list(range(len(keys)))


def test_token_store(spark, docs):
    path = queries.tokenizer_path("byte_bpe_50k.json")
    manifest = token_store.write(docs, path, shard_ids=20)
    assert manifest.count() > 1
    got = token_store.read(manifest).collect()
    assert len(got) == len(ROWS) and all(r["keyed"] for r in got)
    from tokenizers import Tokenizer

    model = Tokenizer.from_file(path)
    start = 0
    ordered = sorted(got, key=lambda r: r["start"])
    rows = sorted(((r[0] if r[0] is not None else token_store.NULL_KEY, r[1] or "") for r in ROWS))
    for (i, t), r in zip(rows, ordered, strict=True):
        ids = [*model.encode(t, add_special_tokens=False).ids, 2]
        assert (r["doc_id"], r["start"], r["n_tokens"]) == (None if i == token_store.NULL_KEY else i, start, len(ids))
        assert r["ids_crc32"] == zlib.crc32(np.array(ids, "<u4").tobytes())
        start += len(ids)
    found = token_store.lookup(manifest, spark.createDataFrame([(4,), (77,), (None,)], "doc_id long")).collect()
    assert Counter(r["doc_id"] for r in found) == {4: 2, None: 1}
    assert token_store.read(token_store.write(docs.limit(0), path)).count() == 0


def test_token_store_special_tokens_and_the_whole_table(spark):
    """Every text of the table, and texts that hold the vocabulary's special token, as the library has them by default."""
    from tokenizers import Tokenizer

    path = queries.tokenizer_path("byte_bpe_50k.json")
    model = Tokenizer.from_file(path)
    special = next(t.content for t in model.get_added_tokens_decoder().values())
    table = [(r["doc_id"], r["text"] or "") for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()]
    table += [(10**6 + k, t) for k, t in enumerate([f"hello {special} world", special, f"x{special}{special} y", special[:-1], f"{special[:5]} {special[5:]}"])]
    manifest = token_store.write(spark.createDataFrame(table, "doc_id long, text string"), path, shard_ids=20_000)
    start, got = 0, {r["doc_id"]: r for r in token_store.read(manifest).collect()}
    for i, text in sorted(table):
        ids = [*model.encode(text, add_special_tokens=False).ids, 2]
        assert (got[i]["start"], got[i]["n_tokens"], got[i]["keyed"]) == (start, len(ids), True) and got[i]["ids_crc32"] == zlib.crc32(np.array(ids, "<u4").tobytes())
        start += len(ids)
    ends = token_store.lookup(manifest, spark.createDataFrame([(i,) for i, _ in table[::7]], "doc_id long")).collect()
    assert {r["doc_id"]: list(r["ids"]) for r in ends} == {i: [*model.encode(t, add_special_tokens=False).ids, 2] for i, t in table[::7]}


@pytest.mark.parametrize("same_hash", [False, True])
def test_encoder(monkeypatch, same_hash):
    monkeypatch.setattr(token_store, "MEMORY", 300)
    if same_hash:  # two values for all pre-tokens
        monkeypatch.setattr(token_store.Encoder, "hashed", lambda self, chars, at: (at % 2 + 1).astype(np.uint64))
    encoder, draw = token_store.Encoder(queries.tokenizer_path("byte_bpe_50k.json")), random.Random(3)
    letters = "ab  \'\'stremvld\u00e9\n\t\r 12_-!.\u00a0\u0141\u00b2\u3042"
    texts = ["".join(draw.choices(letters, k=draw.randint(0, 14))) for _ in range(3000)] + ["", "'s", "'ll", "x'res", "a 's", "don't we'll  ", " " * 5000, "word " * 100_000]
    wanted = encoder.model.encode_batch_fast(texts, add_special_tokens=False)
    for at in range(0, len(texts), 200):
        got = encoder.encode(texts[at : at + 200])
        assert [x.tolist() for x in got] == [x.ids for x in wanted[at : at + 200]]
    assert same_hash or len(encoder.hashes) < 1500


def test_sentencepiece(spark, docs):
    path = queries.tokenizer_path("piece_bpe_32k.model")
    codec = sp_codec.Codec(path)
    for r in sp_codec.encoded(docs.filter("doc_id is not null"), path, ("doc_id", "text")).collect():
        text = r["text"] or ""
        assert r["ids"] == codec.model.encode(text) + [2] and list(r["starts"][1:]) == list(r["ends"][:-1]) and r["ends"][-1] == len(text.encode())
        got = codec.library_spans(text, r["ids"])
        if not any(codec.model.is_byte(i) for i in r["ids"]):  # the library gives a character's bytes to one of its pieces
            assert list(got[1]) == list(r["ends"])
    back = by_id(sp_codec.decoded(sp_codec.encoded(docs, path), path), "text")
    assert back[4] == [("Hello, World",)] * 2 and back[1] == [("",)]
    assert sp_codec.round_trips(docs.limit(0), path).count() == 0


def test_character_map():
    """A trie of one key, 'a' -> 'bc', in the double-array form."""
    units = [0] * 512
    units[0] = 1 << 10  # from the root to places 1 ^ byte
    units[1 ^ ord("a")] = ord("a") | 1 << 8 | 2 << 10  # a key ends here; its value is at place ^ 2
    units[(1 ^ ord("a")) ^ 2] = 1 << 31 | 0
    blob = (4 * len(units)).to_bytes(4, "little") + b"".join(u.to_bytes(4, "little") for u in units) + b"bc\0"
    out, origin = sp_codec.CharacterMap(blob).apply("xaé".encode())
    assert out == "xbcé".encode() and origin.tolist() == [0, 1, 1, 2, 3, 4]


def test_html(spark):
    model = html_extract.fitted([])
    page = "<html><body><nav><a href=/>Home</a></nav><article><h1>A &amp; B</h1><p>Some   text,\nhere.<p>More <b>of</b> it.</article><footer>&copy; us</footer>"
    assert model.text(page) == "A & B\nSome text, here.\nMore of it."
    rows = spark.createDataFrame([(1, "u", None), (2, None, ""), (3, "u", "plain &lt;"), (3, "u", page), (None, "u", "<p>a</p><scr"), (4, "u", "<p>" + "long text. " * 20_000)], "page_id long, url string, html string")
    got = {(r["page_id"], r["n_chars"]) for r in html_extract.extracted(rows, model).collect()}
    assert {(1, 0), (2, 0), (3, 7), (3, 34), (4, 219_999)} <= got
    assert html_extract.extracted(rows.limit(0), model).count() == 0


@pytest.mark.parametrize("extra", ["<svg width='1'/>", "<math/>", "<object data='x' />", "<select><option>o", "<video src='x'>", "<audio>", "<svg><svg><text>in</text></svg><text>out</text></svg>", "<object><object>in</object><p>out</p></object>", "<svg><title/><text>in</text></svg>", "<select><option>o</select>", "<canvas>in</canvas>"])
def test_html_keeps_what_follows(extra):
    model = html_extract.fitted([])
    article = "<h1>A title</h1><p>Some text of the article, here.</p>{}<p>More of it, and the end.</p>"
    want = "A title\nSome text of the article, here.\nMore of it, and the end."
    assert model.text(f"<body>{extra}<article>{article.format('')}</article></body>") == want
    assert model.text(f"<body><article>{article.format(extra)}</article></body>") == want


def test_html_on_pages(spark):
    import html

    got = {r["page_id"]: r["text"] for r in queries.op3_html_tree_model(spark, SF).collect()}
    for r in spark.read.parquet(f"{SF}/pages.parquet").collect():
        body = re.search(r"<article>(.*)</article>", r["html"], re.S)[1]
        blocks = (" ".join(html.unescape(re.sub(r"<[^>]*>", " ", b)).split()) for b in re.split(r"</?(?:p|h1)>", body))
        assert got[r["page_id"]] == "\n".join(b for b in blocks if b)


def naive_spans(t):
    d = pii.digits_of
    out = [("email", m.start(), m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
    out += [("ip", m.start(), m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(x) <= 255 for x in m[0].split("."))]
    out += [("card", m.start(), m.end()) for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t) if 13 <= len(d(m[0])) <= 19 and pii.luhn(d(m[0]))]
    return out + [("phone", m.start(), m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 9 <= len(d(m[0])) <= 15]


@settings(max_examples=300, deadline=None)
@given(st.text(alphabet="0149+-. ()@ab%", max_size=60))
def test_base_spans(text):
    assert pii.base_spans(text) == naive_spans(text)


def test_pii(spark, docs):
    got = by_id(pii.found(docs), "n_email", "n_phone", "spans")
    assert got[10] == [(1, 1, "email:26:35,phone:5:22")] and got[1] == [(0, 0, "")]
    out = pii.redacted(docs)
    assert out.columns == docs.columns and by_id(out, "text", "n_chars")[10] == [("call <PHONE> or <EMAIL>", 23)]
    assert pii.found(docs.limit(0)).count() == 0
    chosen = pii.selector().chosen("call me tel: (555) 123-4567 now", [])
    assert [c[0] for c in chosen] == ["phone"]


def test_phones_and_addresses_of_every_form():
    covers = lambda t, a, b, kind: any(k == kind and x <= a and y >= b for k, x, y in pii.candidates(t))
    for kind, t in [("phone", x) for x in ("0171 2345678", "(0171) 2345678", "030-1234567", "5551234567", "0301234567")] + [("ip", x) for x in ("fe80::1", "::1", "2001:db8::")]:
        assert covers(f"a {t} b", 2, 2 + len(t), kind), t
    true, _ = pii.forms(np.random.default_rng(0))
    for kind, makers in true.items():
        for make in makers:
            for t in (make() for _ in range(50)):
                assert covers(f"a {t} b", 2, 2 + len(t), kind), t
    chooser = pii.selector()
    for t in ("0171 2345678", "(0171) 2345678", "030-1234567", "0301234567"):
        assert pii.hidden(f"please call tel: {t} now", chooser) == "please call tel: <PHONE> now", t
    assert pii.hidden("ping host: fe80::1 now", chooser) == "ping host: <IP> now"
    assert pii.hidden("order no: 123456789012 now", chooser) == "order no: 123456789012 now"


def test_quality(spark, docs, labels):
    got = quality.judged(docs, labels).collect()
    assert len(got) == len(ROWS) and all(0 <= r["posterior"] <= 1 for r in got)
    assert quality.accepted(docs, labels).columns == docs.columns
    assert quality.accepted(docs, labels.limit(0)).count() == len(ROWS)
    assert quality.judged(docs.limit(0), labels).count() == 0
    table, marks = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    right = quality.judged(table, marks).join(marks, "doc_id").agg(F.avg((F.col("kept") == (F.col("quality") == 1)).cast("double"))).first()[0]
    assert right > 0.95


def test_toxicity(spark, docs, labels):
    got = by_id(toxicity.scores(docs, labels), "held_out", "score", "predicted")
    assert sum(map(len, got.values())) == len(ROWS)
    assert all(h == (i is not None and zlib.crc32(str(i).encode()) % 5 == 0) and 0 <= s <= 1 and p == int(s >= 0.5) for i, v in got.items() for h, s, p in v)
    assert {r["score"] for r in toxicity.scores(docs, labels.limit(0)).collect()} == {0.0}
    assert toxicity.scores(docs.limit(0), labels).count() == 0
    table, marks = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    right = toxicity.scores(table, marks).filter("held_out").join(marks, "doc_id").agg(F.avg((F.col("predicted") == F.col("toxic")).cast("double"))).first()[0]
    assert right > 0.85


def test_kneser_ney_sums_to_one():
    c = toxicity.counted(Counter({"ABC": 3, "ABD": 1, "XY": 2}))
    ratio = toxicity.Ratio(c.index.to_numpy(), c.to_numpy(), np.zeros(len(c), np.int64))
    assert ratio.shared.reshape(-1, 32).sum(axis=1) == pytest.approx(1)


def test_boosting():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(600, 3))
    y = ((x[:, 0] > 0) ^ (x[:, 1] > 0)).astype(float)
    assert ((boosting.Boosted(40).fit(x[:400], y[:400]).log_odds(x[400:]) > 0) == y[400:]).mean() > 0.9


@pytest.mark.parametrize("name", list(queries.ORACLES))
def test_twins(spark, name):
    assert twin.compare(spark, SF, queries.QUERIES[name], queries.ORACLES[name]) == ""


def test_pipeline(spark):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_bayes", "minhash_dedup", "pii_redaction", "temperature_mixing", "sentencepiece"]
    rows = spark.read.parquet(f"{SF}/documents.parquet")
    docs = rows
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, SF).cache()
        assert docs.columns == rows.columns
    want = Counter(r["doc_id"] for r in docs.collect())
    got = corpus_pipeline.run(spark, SF).collect()
    assert Counter(r["doc_id"] for r in got) == want
    codec = sp_codec.Codec(queries.tokenizer_path("piece_bpe_32k.model"))
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    assert all(r["n_tokens"] == len(codec.encode(texts[r["doc_id"]])) for r in got)


def drawn_personal_data(rng):
    """(text, kind or None, start, end): sentences from another maker than the one that the trees are fitted on."""
    words = "the of and in report about later team river street morning number open please house garden winter room".split()
    some, d = (lambda: " ".join(rng.choices(words, k=rng.randint(3, 8)))), (lambda k: "".join(rng.choices("0123456789", k=k)))
    hexes = lambda n: ":".join(f"{rng.randrange(1, 65536):x}" for _ in range(n))
    paid = next(x for x in iter(lambda: rng.choice(["4", "51", "37"]) + d(14) + d(2), None) if pii.luhn(x[:16]))[:16]
    dates = f"{rng.randint(1900, 2030)}-{rng.randint(1, 12):02}-{rng.randint(1, 28):02}"
    kind, span, hint = rng.choice([
        ("email", rng.choice(["jane.doe(at)example(dot)org", "k_miller [at] web.de", "anna (at) post.example.fr"]), "write to"), ("ip", rng.choice([hexes(8), f"fe80::{hexes(2)}"]), "server"),
        ("card", ".".join(paid[i : i + 4] for i in range(0, 16, 4)), "credit card"), ("phone", rng.choice([f"({d(3)}) {d(3)}-{d(4)}", f"0{d(3)}-{d(7)}", f"(0{d(2)}) {d(8)}"]), rng.choice(["call", "Telefon:", "fax"])),
        (None, rng.choice([f"{d(4)}-{d(4)}-{d(4)}", dates, f"{d(2)}:{d(2)}:{d(2)}", f"{d(3)}.{d(3)},{d(2)}", d(12), f"978-{d(1)}-{d(5)}-{d(3)}-{d(1)}"]), rng.choice(["order", "invoice", "page", "total", "isbn", "date"])),
    ])
    before = f"{some()} {hint} "
    return before + span + rng.choice([" ", ". ", ", ", "\n"]) + some(), kind, len(before), len(before) + len(span)


def test_pii_spans_that_the_method_adds():
    """Recall and precision of added spans on examples that neither the trees nor their thresholds come from."""
    rng, chooser, hit, wanted, extra = random.Random(41), pii.selector(), Counter(), Counter(), 0
    for _ in range(1500):
        text, kind, start, end = drawn_personal_data(rng)
        base = pii.base_spans(text)
        added = chooser.chosen(text, base)
        good = [s for s in added + base if kind and s[0] == kind and s[1] <= start and end <= s[2] <= end + 2]
        wanted[kind] += 1
        hit[kind] += bool(good)
        extra += sum(s not in good for s in added)
    assert all(hit[k] >= 0.9 * wanted[k] for k in pii.KINDS) and extra <= 0.1 * sum(hit.values())
    assert all(t <= 0.999 for t in chooser.threshold.values())


def test_pii_takes_many_candidates_in_one_text():
    rng = random.Random(1)
    text = " ".join(f"call ({rng.randint(100, 999)}) {rng.randint(100, 999)}-{rng.randint(1000, 9999)}" for _ in range(20_000))
    spans = sorted(s[1:] for s in pii.selector().chosen(text, pii.base_spans(text)))
    assert len(spans) >= 19_000 and all(a[1] <= b[0] for a, b in zip(spans, spans[1:]))


def test_mixture_order(spark):
    """Copies of a row lie apart, blocks hold sources in about their weights, and the order is that of blocks and places."""
    rows = [(i, f"w{i} " * 20, "en", "big" if i % 20 else "small", 20) for i in range(4000)]
    table = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    made = mixing.mixed(table, mixing.MixConfig(entropy_gain=0.5, max_repeat=3.0), numbered=True).collect()
    keys = [(r["_block"], r["_place"], r["doc_id"], r["_copy"]) for r in made]
    assert keys == sorted(keys) and len({r["_block"] for r in made}) == -(-3800 // 128) + -(-200 // 128)
    places = defaultdict(list)
    for k, r in enumerate(made):
        places[r["doc_id"]].append((k, r["_place"]))
    again = [x for x in places.values() if len(x) > 1]
    assert len(again) >= 100 and sum(b[0] - a[0] < 64 for x in again for a, b in zip(x, x[1:])) < 0.1 * len(again)
    assert any(a[1] != b[1] for x in again for a, b in zip(x, x[1:]))  # epochs are permuted each on its own
    share = sum(r["source"] == "small" for r in made) / len(made)
    blocks = defaultdict(list)
    for r in made:
        blocks[r["_block"]].append(r["source"] == "small")
    means = [sum(b) / len(b) for b in blocks.values() if len(b) > 40]
    assert max(abs(m - share) for m in means) < 0.15


WORDS_IN = "Some words that make a plain sentence of usual length, with a comma and a stop."
WORDS_OUT = "Other text of the frame."
X, B = WORDS_IN, WORDS_OUT
#: Pages that the model was tried on while its made pages and weights were chosen: (html, text).
TRIED_PAGES = {
    "text in a div": (f"<body><div>{X} {X}</div></body>", f"{X} {X}"), "paragraph in two divs": (f"<body><div><div><p>{X}</p></div></div></body>", X),
    "a paragraph that is a link": (f"<article><h1>Title</h1><p>{X}</p><p><a href=/x>{X}</a></p></article>", f"Title\n{X}\n{X}"),
    "a list of links": (f"<body><article><h1>Title here</h1><p>{X}</p><ul><li><a href=/x>Alpha one</a></li><li><a href=/y>Beta two</a></li></ul><p>{X}</p></article></body>", f"Title here\n{X}\nAlpha one\nBeta two\n{X}"),
    "advert": (f"<article><h1>Title</h1><p>{X}</p><div class=advert><p>{X}</p></div><p>{X}</p></article>", f"Title\n{X}\n{X}"),
    "sponsor": (f"<article><h1>Title</h1><p>{X}</p><div class='sponsor'>{X}</div><p>{X}</p></article>", f"Title\n{X}\n{X}"),
    "notice": (f'<article><h1>Title</h1><p>{X}</p><p class="notice">{X}</p><p>{X}</p></article>', f"Title\n{X}\n{X}"),
    "frames of divs": (f"<div id=header><a href=/>{B}</a></div><div class=menu><ul><li><a href=/a>Home</a><li><a href=/b>News</a></ul></div><div id=content><h1>Title</h1><p>{X}</p><p>{X}</p></div><div class=sidebar><p>{B}</p></div><div id=footer>{B}</div>", f"Title\n{X}\n{X}"),
    "comments": (f"<main><h1>Title</h1><p>{X}</p></main><section class=comments><h3>Replies</h3><div class=comment><b>Joe</b><p>{X}</p></div></section>", f"Title\n{X}"),
    "a form": (f"<article><p>{X}</p><form action=/s><label>Mail</label><input><p>{B}</p></form><p>{X}</p></article>", f"{X}\n{X}"), "little text": ("<html><body><p>Hi</p></body></html>", "Hi"),
    "an aside": (f"<section class=story><header><h1>Head</h1></header><p>{X}</p><aside class=related><ul><li><a href=/a>Read this</a></ul></aside><p>{X}</p></section>", f"Head\n{X}\n{X}"),
}
#: Pages written after that.
HELD_OUT_PAGES = {
    "steps and a quote": (f"<body><nav><a href=/>Home</a> | <a href=/n>News</a></nav><article><h1>How to</h1><ol><li>{X}</li><li>Short step</li></ol><blockquote><p>{X}</p></blockquote></article><footer>{B}</footer></body>", f"How to\n{X}\nShort step\n{X}"),
    "promotion between sections": (f"<main id=main><section><h2>One</h2><p>{X}</p></section><div class='promo'><a href=/buy>{B}</a></div><section><h2>Two</h2><p>{X}</p></section></main>", f"One\n{X}\nTwo\n{X}"),
    "newsletter box": (f"<article class=post><h1>Head</h1><p>{X}</p><div class=newsletter><p>{B}</p></div><p>{X}</p></article>", f"Head\n{X}\n{X}"),
    "figure and table": (f"<article><h1>Head</h1><figure><img src=a><figcaption>A caption</figcaption></figure><table><tr><th>k</th><td>v w</td></tr></table><p>{X}</p></article><aside class=sidebar><p>{X}</p></aside>", f"Head\nA caption\nk v w\n{X}"),
    "cookie bar": (f"<div id=cookie><p>{X}</p><button>OK</button></div><div class=wrapper><div class=entry><h1>Head</h1><p>{X}</p></div></div>", f"Head\n{X}"),
    "only lines of text": (f"{X}<br>{X}", f"{X} {X}"), "bare section": (f"<section><p>{X}</p><p>{X}</p></section>", f"{X}\n{X}"),
    "reader discussion": (f"<div class=article><h1>Head</h1><p>{X}</p></div><div id=discussion><div class=reply><p>{X}</p></div><div class=reply><p>{X}</p></div></div>", f"Head\n{X}"),
}


@pytest.fixture(scope="module")
def html_model(spark):
    return html_extract.fitted(html_extract.known_pages(spark.read.parquet(f"{SF}/pages.parquet"), spark.read.parquet(f"{SF}/documents.parquet")))


@pytest.mark.parametrize("name", [*TRIED_PAGES, *HELD_OUT_PAGES])
def test_html_layouts(html_model, name):
    source, text = {**TRIED_PAGES, **HELD_OUT_PAGES}[name]
    assert html_model.text(source) == text
