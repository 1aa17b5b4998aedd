"""Language, tokens, fingerprints and URL filters."""

import hashlib
import random
import zlib

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from spillway.llm import bpe, fingerprint, langid, queries, url_filter

PATH = queries.vocabulary_path()


@pytest.fixture(scope="module")
def codec():
    return bpe.Codec(PATH, leaf=64)


def odd_texts():
    r = random.Random(5)
    return [
        "", " ", "a" * 5_000, " " * 3_000, "x" + " " * 3_000 + "y", "é" * 2_000, "😀" * 1_500, "".join(r.choice("abcdeftionthe") for _ in range(20_000)), "foo<|endoftext|>bar" + "ab" * 900, "\n" * 1_000 + "a",
        "𝔘" * 700 + "  ", "日本語" * 800 + "'s  x", "".join(r.choice("éèaβ日😀") for _ in range(4_000)), "0123456789" * 400, "!?" * 900, " " * 800 + " " * 700, "a\u00a0 b c  d\te  \n f \u3000 g", " a b ", "it's we'll  don't",
    ]


def test_tokens_are_the_librarys(codec):
    for t in odd_texts():
        want = codec.whole.encode(t, add_special_tokens=False).ids
        assert np.frombuffer(codec.encode_all([t])[0], "<u4").tolist() == want
        assert codec.decode(np.array(want)) == codec.whole.decode(want, skip_special_tokens=False)


PIECES = ["a", "b", "the", "'s", "'re", "'", "s", "re", " ", "  ", "\n", "\t", "1", "23", "!", "...", "é", "ß", "日", "😀", "\u3000", "\u00a0", "½", "٣", "<|endoftext|>", "<", "|>", "x" * 70, " " * 80, "!" * 90, "1" * 75, "'" * 66, "日" * 50, "e\u0301", "\r\n", "\x00", "\u0085", "ǅ"]


@pytest.mark.parametrize("leaf", [1, 2, 7, 64])
def test_any_cuts_give_the_librarys_tokens(leaf):
    r = random.Random(leaf)
    small = bpe.Codec(PATH, leaf=leaf, threads=2)
    texts = ["".join(r.choice(PIECES) for _ in range(r.randint(0, 60))) for _ in range(300)]
    for t, got, want in zip(texts, small.encode_all(texts), small.whole.encode_batch(texts, add_special_tokens=False), strict=True):
        assert np.frombuffer(got, "<u4").tolist() == want.ids, t


def test_every_text_passes_the_tree(spark, sf):
    """Each text of the table is cut into its leaves, and each cut is joined."""
    texts = [r.text or "" for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    codec = bpe.Codec(PATH)
    got = codec.encode_all(texts)
    assert codec.joins == sum(max(0, -(-len(t) // bpe.LEAF) - 1) for t in texts) > len(texts)
    assert sum(len(t) > bpe.LEAF for t in texts) > 0.8 * len(texts)
    assert [np.frombuffer(x, "<u4").tolist() for x in got] == [e.ids for e in codec.whole.encode_batch(texts, add_special_tokens=False)]


def test_op10_on_the_table(spark, sf, codec):
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    for r in queries.op10_bpe(spark, sf).collect():
        ids = codec.whole.encode(texts[r.doc_id], add_special_tokens=False).ids
        assert (r.n_tokens, r.ids_sha256) == (len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest())
        assert r.decoded_sha256 == hashlib.sha256(codec.whole.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_tokens_of_nulls(docs):
    out = docs([(1, None), (2, ""), (3, "x"), (3, "x")]).select("doc_id", bpe.encoder(PATH)(F.col("text")).alias("ids")).select("doc_id", F.octet_length("ids").alias("n"), bpe.decoder(PATH)(F.col("ids")).alias("t")).orderBy("doc_id").collect()
    assert [(r.n, r.t) for r in out] == [(0, ""), (0, ""), (4, "x"), (4, "x")]
    assert docs([]).select(bpe.encoder(PATH)(F.col("text"))).count() == 0


def test_language_held_out_accuracy(spark):
    rows = queries.op7_language(spark, "/root/testdata/sf0.01").join(spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "lang"), "doc_id").collect()
    held = [r for r in rows if r.held_out]
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in rows)
    assert sum(r.lang == r.lang_pred for r in held) / len(held) > 0.97
    assert all(0 <= r.score <= 1 for r in rows)


def test_language_of_odd_texts(spark, docs):
    d = {"en": b"the of and that is " * 50, "fr": "le la est une été ".encode() * 50}
    rows = [(1, None), (2, ""), (3, "123 !?"), (4, "une été est la"), (5, "that is the"), (6, "the of " * 30_000), (7, "the"), (7, "the")]
    out = {r.doc_id: r.r for r in docs(rows).select("doc_id", langid.classifier(spark, d)(F.col("text")).alias("r")).collect()}
    assert [out[i].lang_pred for i in range(1, 7)] == ["und", "und", "und", "fr", "en", "en"]
    kept = langid.keep_identified(docs(rows), d)
    assert {4, 5, 6} <= {r.doc_id for r in kept.collect()} and kept.columns == docs(rows).columns
    assert {r.r.lang_pred for r in docs(rows).select(langid.classifier(spark, {})(F.col("text")).alias("r")).collect()} == {"und"}
    assert langid.train(docs([])) == {}


def test_languages_in_blocks(spark, docs, monkeypatch):
    """More languages than are opened at once: every text is compared with all of them."""
    letters = "abcdefghijklmnopqrstuvwxyz"
    words = {f"l{k:02}": [f"{letters[k]}{a}{letters[(k * 7) % 26]}{a}" for a in letters] for k in range(20)}
    d = {n: " ".join(w * 20).encode() for n, w in words.items()}
    rows = [(k, " ".join(w[::-1] * 3)) for k, w in enumerate(words.values())]
    want = sorted((r.doc_id, *r.r) for r in docs(rows).select("doc_id", langid.classifier(spark, d)(F.col("text")).alias("r")).collect())
    assert [x[1] for x in want] == sorted(words)
    held = [3]
    monkeypatch.setattr(langid, "OPEN_LANGUAGES", held[0])
    blocks = langid.classifier(spark, d)
    assert sorted((r.doc_id, *r.r) for r in docs(rows).select("doc_id", blocks(F.col("text")).alias("r")).collect()) == want


def test_every_language_is_learned(docs):
    rows = [(i, f"text {i} of it") for i in range(900)]
    many = docs(rows).withColumn("lang", F.concat(F.lit("l"), F.col("doc_id") % 450))
    assert len(langid.train(many)) == 450


def test_training_is_bounded(docs):
    rows = [(i, f"text number {i} " * 300) for i in range(600)] + [(9_999, None)]
    (name, data), = langid.train(docs(rows)).items()
    assert name == "en" and len(data) <= langid.DICTIONARY_BYTES


def reference_pairs(rows):
    rows = sorted(rows, key=lambda r: -r[0])
    out = {}
    for i, (k, t) in enumerate(rows):
        nxt = rows[(i + 1) % len(rows)][1] or ""
        t = t or ""
        n = len(t) // 3
        out[k] = (t, t[: len(t) - n] + nxt[:n], nxt)
    return out


def test_fingerprints(docs, spark):
    rows = [(i, f"Doc {i % 5} ÀB ﬁ\t{'x' * (i % 7)}") for i in range(40)] + [(100, None), (101, ""), (102, "é" * 50_000), (103, "z")]
    want = reference_pairs(rows)
    for parts in (1, 3, 50):
        out = {r.doc_id: r for r in fingerprint.with_neighbour(docs(rows), partitions=parts).collect()}
        assert len(out) == len(rows)
        for k, (t, edited, nxt) in want.items():
            r = out[k]
            assert r.n_chars == len(t) and r.edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
            assert r.digest == xxhash.xxh3_128_hexdigest(fingerprint.canonical(t).encode())
            assert r.same_edited == (fingerprint.canonical(edited) == fingerprint.canonical(t))
            assert r.same_next == (fingerprint.canonical(nxt) == fingerprint.canonical(t))
    assert fingerprint.with_neighbour(docs([])).count() == 0


def test_a_repeated_id_is_dealt_by_hash(docs, spark):
    """Two rows in five have one id: they are dealt into several ranges, and every row still meets the row before it."""
    rows = [(7 if i % 5 < 2 else 1_000 + i if i % 2 else i - 500, f"text {i} {'x' * (i % 9)}") for i in range(400)] + [(None, "n"), (None, "m")]
    cuts = np.array([1, 7, 7, 7, 9])
    h = np.array([-(2**63), -1, 0, 2**63 - 1, 5, 5, 5], np.int64)
    got = fingerprint.range_of(np.array([7, 7, 7, 7, 0, 8, 9]), np.zeros(7, bool), h, cuts)
    assert got.tolist() == [3, 4, 4, 5, 1, 5, 6]
    df = docs(rows)
    ordered = [(r.doc_id, r.text) for r in df.select("doc_id", "text", F.xxhash64("text").alias("x")).orderBy(F.asc_nulls_first("doc_id"), "x").collect()]
    want = []
    for k, (i, t) in enumerate(ordered):
        nxt, n = ordered[k - 1][1], len(t) // 3
        want.append((i or -1, hashlib.sha256((t[: len(t) - n] + nxt[:n]).encode()).hexdigest()))
    out = fingerprint.with_neighbour(df, partitions=10)
    assert sorted((r.doc_id or -1, r.edited_sha256) for r in out.collect()) == sorted(want)


def test_canonical_copies(docs):
    rows = [(1, "Ab  c"), (2, " aB\nC "), (3, "ab d"), (4, None), (5, ""), (5, "")]
    out = {r.doc_id: r.fingerprint for r in fingerprint.fingerprints(docs(rows)).collect()}
    assert out[1] == out[2] != out[3] and out[4] == out[5]
    groups = {r.first_id: r.n for r in fingerprint.copy_groups(docs(rows)).collect()}
    assert groups == {1: 2, 3: 1, 4: 3}
    assert "t" in fingerprint.fingerprints(docs(rows)).columns


def test_clashes_of_edited_texts(spark, docs):
    pairs = spark.createDataFrame([("d1", "s1", "d2", "s2"), ("d2", "s3", "d4", "s4"), ("d5", "s5", "d5", "s5")], "digest string, sha string, edited_digest string, edited_sha string")
    assert [r.clash for r in fingerprint.all_clashes(pairs, docs([(1, "a"), (2, "b")]).select("text")).collect()] == ["d2"]


def test_op5_on_the_table(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    want = reference_pairs(rows)
    out = queries.op5_fingerprint(spark, sf).collect()
    assert len(out) == len(rows)
    for r in out:
        t, edited, nxt = want[r.doc_id]
        own, new, after = (fingerprint.canonical(x) for x in (t, edited, nxt))
        assert (r.n_chars, r.edited_sha256) == (len(t), hashlib.sha256(edited.encode()).hexdigest())
        assert (r.fingerprint, r.edited_fingerprint) == tuple(xxhash.xxh3_128_hexdigest(x.encode()) for x in (own, new))
        assert (r.near_edited, r.near_next) == (float(own == new), float(own == after))


def test_collisions_are_told_apart(docs, monkeypatch, spark):
    monkeypatch.setattr(fingerprint, "digest", lambda canon: "same")
    out = {r.doc_id: r.fingerprint for r in fingerprint.fingerprints(docs([(1, "a"), (2, "b"), (3, "A")])).collect()}
    assert out[1] == out[3] != out[2]


def plain_url(u):
    if u is None or "://" not in u:
        return "", ""
    rest = u.split("://", 1)[1]
    cut = min([i for i in map(rest.find, "/?#") if i >= 0], default=len(rest))
    path = rest[cut:]
    end = min([i for i in map(path.find, "?#") if i >= 0], default=len(path))
    return "".join(c.lower() if c.isascii() else c for c in rest[:cut]), path[:end]


def plain_rule(host, path):
    fits = [(len(h + p), h + p, a) for a, h, p in queries.URL_RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return max(fits)[1:] if fits else (None, None)


URLS = [None, "", "no scheme", "http://", "://x", "HTTP://A.Example.ORG/es/1?q", "http://example.org/en/12#x", "http://example.com/de/", "https://m.example.com/fr/1", "http://xexample.org/es/1", "http://org", "http://a.org/", "http://É.Org/x", "a://b://c/d", "http://h?x=/y", "http://h/" + "p" * 50_000, "http://u@h:80/a\nb"]


def test_url_rules(spark):
    rows = [(i, u, "clash", 0.5) for i, u in enumerate(URLS)]
    df = spark.createDataFrame(rows, "page_id bigint, url string, host string, p double")
    w = url_filter.train()
    out = {r.page_id: r for r in url_filter.judge(df, queries.URL_RULES, w).collect()}
    for i, u, *_ in rows:
        host, path = plain_url(u)
        rule, action = plain_rule(host, path)
        j = out[i].judged
        assert (j.host, j.path, j.rule) == (host, path, rule)
        assert j.verdict == (action or ("block" if j.probability >= 0.5 else "allow"))
        assert abs(j.probability - plain_probability(host, path, w)) < 1e-9
        assert out[i].host == "clash"
    assert url_filter.judge(df.limit(0), queries.URL_RULES, w).count() == 0


def plain_probability(host, path, w):
    seen = set()
    for salt, text in enumerate((host, path)):
        data = [1, *map(ord, text), 1]
        for k in url_filter.SIZES:
            for i in range(len(data) - k + 1):
                h = salt * 8 + k
                for c in data[i : i + k]:
                    h = ((h ^ c) * 0x100000001B3) % 2**64
                seen.add((h ^ (h >> 29)) % url_filter.BUCKETS)
    z = w[-1] + (sum(w[b] for b in sorted(seen)) / len(seen) ** 0.5 if seen else 0)
    return 1 / (1 + np.exp(-z))


#: Addresses whose names the table of the module doesn't have.
HELD_OUT = (
    *((u, 1) for u in ("http://discount-pills.shop/buy/9", "https://super-casino-bonus.net/spin", "http://poker-jackpot.example.org/en/5", "https://cheap-watches-replica.biz/", "http://fast-cash-loans.info/apply", "https://spam-network.example.com/links", "http://free-crack-keygen.net/download", "https://xxx-cams-free.org/live", "http://prize-winner-click.com/free", "https://diet-pills-cheap.example.net/fr/1")),
    *((u, 0) for u in ("https://www.gallery.example.org/en/rooms", "http://news.thther.example.net/de/88", "https://library.city.org/catalogue/7", "http://garden.example.com/en/roses", "https://weather.example.org/de/heute", "http://school.thering.net/en/classes", "https://recipes.home.com/fr/pain", "http://docs.project.net/guide/install.html", "https://forum.music.org/en/thread/11", "http://museum.example.net/es/obras/3")),
)


def test_url_model_on_addresses_it_has_not_seen():
    found = url_filter.evaluate(url_filter.train(), HELD_OUT)
    assert not {plain_url(u)[0] for u, _ in HELD_OUT} & {plain_url(u)[0] for u, _ in url_filter.LABELLED}
    assert found["accuracy"] >= 0.85 and found["precision"] >= 0.8, found


def test_op3_on_the_table(spark):
    """Every row of the query against plain Python, the model's probability included."""
    sf, w = "/root/testdata/sf0.01", url_filter.train()
    urls = {r.page_id: r.url for r in spark.read.parquet(f"{sf}/pages.parquet").collect()}
    out = queries.op3_url_filter(spark, sf).collect()
    assert len(out) == len(urls) and {r.verdict for r in out} == {"allow", "block"}
    for r in out:
        host, path = plain_url(urls[r.page_id])
        rule, action = plain_rule(host, path)
        p = plain_probability(host, path, w)
        assert (r.host, r.path, r.rule) == (host, path, rule) and abs(r.probability - p) < 1e-9
        assert r.verdict == (action or ("block" if r.probability >= 0.5 else "allow"))


def test_url_model_learns_its_table():
    w = url_filter.train()
    right = [(plain_probability(*plain_url(u), w) >= 0.5) == bool(y) for u, y in url_filter.LABELLED]
    assert sum(right) >= len(right) - 1
    assert all(url_filter.split_address(u) == plain_url(u) for u in URLS if u is not None)
    assert plain_probability("www.cheap-pills.example.com", "/en/680", w) > 0.5 and plain_probability("spam-farm.example.org", "/en/728", w) > 0.5
    assert plain_probability("therat.example.net", "/en/231", w) < 0.5


def test_features_of_empty_batches():
    assert [len(x) for x in url_filter.features(pa.array([], pa.string()), pa.array([], pa.string()))] == [0, 0, 0]
