"""Near copies, shared lines, benchmark passages, archives and the pipeline."""

import base64
import datetime
import glob
import hashlib
import random
import re
import tracemalloc
import zlib
from collections import defaultdict
from pathlib import Path

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from spillway.llm import decontaminate, line_dedup, near_dup, queries, shared, warc
from spillway.llm.shared import SPACE_WORDS, WordHasher

WORDS = [f"w{i}" for i in range(400)]


def lower(t):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")


def brute_components(rows, percent, size):
    sets = {}
    for i, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", lower(t))
        sets[i] = {tuple(w[k : k + size]) for k in range(len(w) - size + 1)} if len(w) >= size else {tuple(w)} if w else set()
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    by = defaultdict(list)
    for i, s in sets.items():
        for x in s:
            by[x].append(i)
    for a, b in {(a, b) for v in by.values() for a in v for b in v if a < b}:
        k = len(sets[a] & sets[b])
        if 100 * k >= percent * (len(sets[a]) + len(sets[b]) - k):
            x, y = sorted((find(a), find(b)))
            root[y] = x
    return {i: (len(sets[i]), find(i)) for i in sets}


def corpus(seed, groups=8, copies=12, length=60):
    r = random.Random(seed)
    rows = [(9_000, None), (9_001, ""), (9_002, " \t\n"), (9_003, "one"), (9_004, "ONE"), (9_005, "one two"), (9_006, "w " * 3_000), (9_007, "w " * 2_000)]
    for g in range(groups):
        base = [r.choice(WORDS) for _ in range(r.randint(4, length))]
        for c in range(r.randint(1, copies)):
            words = list(base)
            for _ in range(r.randint(0, 3)):
                words[r.randrange(len(words))] = r.choice(WORDS)
            rows.append((g * 100 + c, " ".join(words).title() if c % 3 == 0 else "  ".join(words)))
    return rows


@pytest.mark.parametrize(("seed", "percent", "size"), [(1, 85, 3), (2, 80, 5), (3, 50, 2)])
def test_components_equal_brute_force(docs, seed, percent, size):
    rows = corpus(seed)
    want = brute_components(rows, percent, size)
    out = near_dup.near_components(docs(rows), percent=percent, size=size).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in out} == want
    assert all(r.kept == (r.doc_id == r.component_id) for r in out)


def test_a_large_group_of_near_copies(docs, spark):
    """Each copy differs from the base in its own place, so copies are less alike than each is to the base."""
    r = random.Random(9)
    base = [r.choice(WORDS) for _ in range(120)]
    rows = []
    for i in range(300):
        words = list(base)
        for _ in range(r.randint(0, 4)):
            words[r.randrange(120)] = f"x{i}"
        rows.append((i, " ".join(words)))
    out = near_dup.near_components(docs(rows), percent=85, size=3).collect()
    assert {x.doc_id: (x.n_shingles, x.component_id) for x in out} == brute_components(rows, 85, 3)


def test_one_copy_stays(docs):
    rows = [(1, "a b c d e f g"), (2, "A b c d e f g"), (3, "other words stand here now"), (4, None), (5, None), (6, "")]
    df = docs(rows)
    out = near_dup.drop_near_copies(df)
    assert sorted(r.doc_id for r in out.collect()) == [1, 3, 4, 5, 6] and out.columns == df.columns
    assert near_dup.drop_near_copies(docs([])).count() == 0
    twice = near_dup.near_components(docs([(1, "a b c"), (1, "x y z"), (2, "A b c"), (2, "A b c")]), percent=85, size=3)
    assert sorted((r.doc_id, r.component_id) for r in twice.collect()) == [(1, 1), (1, 1), (2, 1), (2, 1)]


def test_layouts_and_estimates():
    for percent in (50, 80, 85, 95):
        x = near_dup.Layout.of(percent, 3)
        assert (1 - (percent / 100) ** x.rows) ** x.bands <= near_dup.MISS
    a, b = near_dup.multipliers(360)
    r = np.random.default_rng(3)
    pool = r.integers(0, 2**63, 3_000).astype(np.uint64)
    one, two = np.unique(pool[:2_000]), np.unique(pool[500:2_500])
    x, y = near_dup.registers(one, a, b), near_dup.registers(two, a, b)
    got = near_dup.joint_estimate(*(np.array([(f(x, y)).sum()]) for f in (np.greater, np.less, np.equal)), np.array([2_000.0]), np.array([2_000.0]))
    assert abs(got[0] - 0.6) < 0.1
    both = near_dup.registers(np.union1d(one, two), a, b)
    assert (both == np.maximum(x, y)).all()  # sketches of unions are maxima


def test_components_of_a_graph(spark):
    r = random.Random(4)
    edges = [(i, i + 1) for i in range(0, 60)] + [(100 + r.randrange(50), 100 + r.randrange(50)) for _ in range(40)]
    root = {}

    def find(i):
        root.setdefault(i, i)
        while root[i] != i:
            i = root[i]
        return i

    for a, b in edges:
        x, y = sorted((find(a), find(b)))
        root[y] = x
    got = {x.node: x.root for x in near_dup.components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    alone = {i for i in root if find(i) == i and i not in got.values()}
    assert {**got, **{i: i for i in got.values()}} == {i: find(i) for i in root if i not in alone}


def test_word_hashes():
    h = WordHasher(SPACE_WORDS)
    words, at = h(pa.array(["Ab c", "", "aB", " é  É ", "c"]))
    assert at.tolist() == [0, 2, 2, 3, 5, 6]
    assert words[0] == words[2] and words[1] == words[5] and words[3] != words[4]


def brute_lines(rows):
    keys = defaultdict(set)
    split = [(i, (t or "").split("\n")) for i, t in rows]
    key = lambda x: lower(x.strip(" \t\n\x0b\x0c\r"))
    for n, (i, lines) in enumerate(split):
        for x in lines:
            if len(key(x)) >= 20:
                keys[key(x)].add((i, n))
    lost = {k: max(i for i, _ in v) for k, v in keys.items() if len(v) >= 3}
    return [(i, len(lines), "\n".join(x for x in lines if key(x) not in lost or lost[key(x)] == i)) for i, lines in split]


LINE = "This line stands in many documents"
LINE_ROWS = [(i, f"{LINE if i % 2 else LINE.upper() + chr(9)}\nown {i}\n\n{LINE}") for i in range(10)] + [(20, None), (21, ""), (22, "\n\n"), (23, "ÉÉÉÉÉÉÉÉÉÉÉÉÉÉÉÉÉÉÉÉ x"), (24, "éééééééééééééééééééé x"), (25, "twice in one document here\ntwice in one document here\r"), (26, "short"), (27, "short"), (28, "short"), (29, "x\n" * 20_000 + "another line in two docs\n"), (30, "another line in two docs"), (31, f"  {LINE}  \x0b")]


def test_shared_lines(docs):
    df = docs(LINE_ROWS)
    out = {r.doc_id: r.text for r in line_dedup.drop_shared_lines(df).collect()}
    for i, _, kept in brute_lines(LINE_ROWS):
        assert (out[i] or "") == kept, i
    assert out[20] is None and line_dedup.drop_shared_lines(df).columns == df.columns
    assert line_dedup.drop_shared_lines(docs([])).count() == 0
    maps = line_dedup.keep_bitmaps(df).collect()
    assert {r.doc_id for r in maps} == set(range(10))


def test_repeated_rows_share_bitmaps(docs):
    rows = [(1, LINE), (1, LINE), (1, f"other\n{LINE}"), (2, LINE), (3, LINE)]
    out = sorted((r.doc_id, r.text) for r in line_dedup.drop_shared_lines(docs(rows)).collect())
    assert out == [(1, ""), (1, ""), (1, "other"), (2, ""), (3, LINE)]


def test_hot_lines_and_copies_are_dealt_into_parts(docs, monkeypatch):
    """Keys count as hot from a few rows on: the results stay, and no part of a join has more than a share of a hot key's rows."""
    monkeypatch.setattr("spillway.llm.line_dedup.HOT_ROWS", 3)
    monkeypatch.setattr("spillway.llm.near_dup.HOT_ROWS", 3)
    out = {r.doc_id: r.text for r in line_dedup.drop_shared_lines(docs(LINE_ROWS)).collect()}
    assert all((out[i] or "") == kept for i, _, kept in brute_lines(LINE_ROWS))
    rows = corpus(21) + [(50_000 + i, "the same words stand here again and again") for i in range(40)]
    got = near_dup.near_components(docs(rows), percent=85, size=3).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == brute_components(rows, 85, 3)


def test_a_dealt_join_has_no_large_task(spark):
    """One key in every row: its rows reach all tasks alike."""
    many = spark.range(64_000).select(F.lit(7).cast("bigint").alias("k"), "id")
    few = spark.createDataFrame([(7, "x"), (8, "y")], "k bigint, v string")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        out = shared.dealt_join(many, few, ["k"], F.xxhash64("id"), few.where("k = 7"))
        tasks = [r["count"] for r in out.groupBy(F.spark_partition_id().alias("p")).count().collect()]
        assert out.count() == 64_000 and len(tasks) == 4 and max(tasks) <= 2 * sorted(tasks)[len(tasks) // 2]
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.conf.unset("spark.sql.adaptive.enabled")


def test_the_keeper_is_the_first_occurrence(docs):
    rows = line_dedup.occurrences(docs([(1, LINE), (2, f"{LINE}"), (3, f"x\n\n{LINE}\n{LINE}")]), doc_id="doc_id", text="text", least_chars=20)
    (r,) = line_dedup.shared_keys(rows, least_docs=3).collect()
    assert (r.keeper, r.first_line, r.docs) == (3, 2, 3)


def test_long_bitmaps(docs):
    rows = [(i, "\n".join(f"{LINE} {k}" if k % 3 else f"own {i} {k}" for k in range(700))) for i in range(4)]
    out = {r.doc_id: r.text for r in line_dedup.drop_shared_lines(docs(rows)).collect()}
    assert all(out[i] == kept for i, _, kept in brute_lines(rows))


def brute_hits(text, items, window=10):
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(text))
    hit, found = set(), set()
    for name, t in items:
        w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(t))
        k = min(window, len(w))
        for j in range(len(w) - k + 1 if k else 0):
            for i in range(len(words) - k + 1):
                if words[i : i + k] == w[j : j + k]:
                    hit |= set(range(i, i + k))
                    found.add(str(name))
    return len(words), len(hit), sorted(found)


@pytest.mark.parametrize("block_bytes", [1 << 20, 120])
def test_contamination(docs, spark, block_bytes):
    r = random.Random(2)
    items = [(i, " ".join(r.choice(WORDS[:50]) for _ in range(r.randint(0, 30)))) for i in range(12)] + [(50, None), (51, ""), (52, "w1 W2"), (53, "éa b-c 7"), (54, "zz"), (9, "zz")]
    rows = [(i, " ".join(r.choice(WORDS[:50]) for _ in range(80))) for i in range(10)] + [(20, None), (21, ""), (22, "...")]
    rows += [(30 + i, f"{rows[i][1]}, {items[i][1].upper()}! tail {items[(i + 1) % 12][1]}") for i in range(10)] + [(40, "w1! w2; ÉA éa B C 7 zz zz"), (40, "w1! w2; ÉA éa B C 7 zz zz"), (41, (items[3][1] or "w1 w2") + " " + "q " * 30_000)]
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    out = decontaminate.contamination(docs(rows), bench, block_bytes=block_bytes).collect()
    assert sorted((r.doc_id, r.n_words, r.n_hit, r["items"]) for r in out) == sorted((i, *brute_hits(t, items)) for i, t in rows)
    for r in out:
        for m in r.matches:
            assert m.n_words >= 1 and m.item in r["items"]
    kept = decontaminate.decontaminate(docs(rows), bench, block_bytes=block_bytes)
    assert sorted(r.doc_id for r in kept.collect()) == sorted(i for i, t in rows if not brute_hits(t, items)[1])
    assert kept.columns == docs(rows).columns


def test_longest_match_and_empty_tables(docs, spark):
    passage = " ".join(WORDS[:25])
    bench = spark.createDataFrame([(7, passage)], "item_id bigint, text string")
    (row,) = decontaminate.contamination(docs([(1, f"a b {' '.join(WORDS[3:20])} c")]), bench).collect()
    assert [(m.item, m.doc_word, m.item_word, m.n_words) for m in row.matches] == [("7", 2, 3, 17)]
    assert decontaminate.contamination(docs([]), bench).count() == 0
    assert decontaminate.decontaminate(docs([(1, passage)]), bench.limit(0)).count() == 1


def test_suffix_arrays_are_in_full_order():
    r = np.random.default_rng(1)
    for kinds, n in ((2, 60), (3, 200), (1, 50)):
        code = r.integers(0, kinds + 1, n).astype(np.uint32)
        code[-1] = 0
        s = decontaminate.Sequence(code)
        suffix = lambda i: code[i : i + s.run[i]].tolist()  # noqa: B023, E731
        for least in (1, 3):
            runs = [i for i in range(n) if code[i] and len(max((suffix(j) for j in range(i + 1) if code[j : i + 1].all()), key=len)) >= least]
            got = s.suffix_array(least, 2).tolist()
            assert sorted(got) == runs and [suffix(i) for i in got] == sorted(suffix(i) for i in runs)


def test_longest_matches_equal_brute_force(docs, spark):
    r = random.Random(6)
    items = [(i, " ".join(r.choice("abc") for _ in range(r.randint(4, 40)))) for i in range(6)]
    rows = [(i, " ".join(r.choice("abcd") for _ in range(60)) + f" {items[i][1]} " * (i % 2)) for i in range(6)]
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    for block_bytes in (1 << 20, 60):
        for row in decontaminate.contamination(docs(rows), bench, window=4, block_bytes=block_bytes).collect():
            words, end, want = rows[row.doc_id][1].split(), 0, []
            for i in range(len(words)):
                best = max((k for _, t in items for j in range(len(t.split())) for k in range(len(t.split()) - j + 1) if words[i : i + k] == t.split()[j : j + k]), default=0)
                if best >= 4 and i + best > end:
                    end = i + best
                    want.append((i, best))
            assert [(m.doc_word, m.n_words) for m in row.matches] == want
            for m in row.matches:
                assert dict(items)[int(m["item"])].split()[m.item_word : m.item_word + m.n_words] == words[m.doc_word : m.doc_word + m.n_words]


def test_repetitive_texts_stay_small():
    """A text of one word against an item of the same word: places are never multiplied by windows."""
    tests = decontaminate.TestSuffixes.build([("1", "ha " * 10_000), ("2", "ha " * 9)], 10)
    tracemalloc.start()
    out = decontaminate.matches_of(pa.array(["ha " * 100_000, "x ha"]), WordHasher(decontaminate.ALNUM_WORDS), tests, decontaminate.Sequence(tests.code)).to_pylist()
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 300 << 20, peak
    assert out[0]["items"] == ["1", "2"] and out[0]["hits"] == [{"first": 0, "after": 100_000}] and out[1]["items"] == []
    assert [(m["doc_word"], m["n_words"]) for m in out[0]["matches"]] == [(i, 10_000) for i in range(90_001)]


def html_pages():
    big = "<p>" + "é😀x" * 3_000
    return [(0, "http://a/", "<p>one"), (1, "http://b/", "<p>one"), (2, "http://c/\r\nX: y", None), (3, None, ""), (4, "http://d/", big), (5, "http://e/", big), (6, "http://f/", "WARC/1.1\r\n\r\n0\r\n\r\n"), (7, "u", "a\r\n\r\n"), (7, "u", "a\r\n\r\n")]


@pytest.mark.parametrize("segment_bytes", [1 << 18, 700])
def test_archives_round_trip(spark, tmp_path, segment_bytes):
    rows = html_pages()
    df = spark.createDataFrame(rows, "page_id bigint, url string, html string").withColumn("digest", F.lit("clash"))
    path = str(tmp_path / "archive")
    warc.write_archive(df, path, segment_bytes=segment_bytes)
    out = warc.read_archive(spark, path).collect()
    assert len(out) == len(rows)
    first = {}
    for i, _, h in sorted(rows, key=lambda r: r[0]):
        first.setdefault(h or "", i)
    html = {i: h or "" for i, _, h in rows}
    for r in out:
        i = int(r.page_id)
        assert r.complete and r.declared_digest == base64.b32encode(hashlib.sha1(html[i].encode()).digest()).decode()
        if first[html[i]] == i:
            assert r.record_type == "response" and bytes(r.payload) == html[i].encode() and r.digest == r.declared_digest and r.refers_to is None
        else:
            assert r.record_type == "revisit" and int(r.refers_to) == first[html[i]] and r.payload is None


def test_missing_segments_are_reported(spark, tmp_path):
    path = str(tmp_path / "broken")
    warc.write_archive(spark.createDataFrame([(1, "u", "x" * 5_000)], "page_id bigint, url string, html string"), path, segment_bytes=600)
    records = warc.read_records(spark, path)
    assert records.where("segment > 1").count() > 3
    (r,) = warc.reassembled(records.where("segment <> 2")).collect()
    assert not r.complete and r.block is None
    assert warc.unchunked(warc.chunked(b"abc" * 9_999)) == b"abc" * 9_999
    shorter = records.where("segment <= 2").withColumn("total_length", F.lit(9_999).cast("bigint"))
    assert not warc.reassembled(shorter).first().complete  # the numbers run on, the total length doesn't agree
    with pytest.raises(ValueError):
        warc.unchunked(b"5\r\nab\r\n0\r\n\r\n")


def test_records_are_members_with_the_required_headers(spark, tmp_path):
    path, when = str(tmp_path / "members"), datetime.datetime(2020, 1, 2, 3, 4, 5, tzinfo=datetime.UTC)
    rows = [(i, f"http://a/{i}", "x" * n) for i, n in enumerate((0, 10, 3_000, 3_000, 70_000))] + [(9, "http://a/9", "x" * 3_000), (9, "http://a/9", "other")]
    warc.write_archive(spark.createDataFrame(rows, "page_id bigint, url string, html string"), path, date=when)
    members = []
    for name in sorted(glob.glob(f"{path}/part-*")):
        data = Path(name).read_bytes()
        while data:
            code = zlib.decompressobj(31)
            members.append(code.decompress(data))
            data = code.unused_data
            assert code.eof
    assert len(members) == warc.read_records(spark, path).count() > len(rows)
    for m in members:
        head, _, block = m.partition(b"\r\n\r\n")
        named = dict(line.split(": ", 1) for line in head.decode().split("\r\n")[1:])
        assert head.startswith(b"WARC/1.1\r\n") and named["WARC-Date"] == "2020-01-02T03:04:05Z" and named["WARC-Record-ID"].startswith("<urn:uuid:")
        assert len(block) == int(named["Content-Length"]) + 4 and block.endswith(b"\r\n\r\n")
        assert (named.get("Content-Type") == "application/http;msgtype=response") == (named["WARC-Type"] != "continuation")
    got = warc.read_archive(spark, path).collect()
    assert sorted((int(r.page_id), r.record_type, r.complete) for r in got) == sorted((i, "revisit" if i in (3, 9) and len(h) == 3_000 else "response", True) for i, _, h in rows)
    plain = str(tmp_path / "plain.warc")
    Path(plain).write_bytes(b"".join(members))
    assert warc.read_records(spark, plain).count() == len(members)
    Path(plain).write_bytes(Path(sorted(glob.glob(f"{path}/part-*"))[0]).read_bytes()[:-9])
    with pytest.raises(Exception, match="ends inside|shorter"):
        warc.read_records(spark, plain).collect()


def test_empty_archive(spark, tmp_path):
    warc.write_archive(spark.createDataFrame([], "page_id bigint, url string, html string"), str(tmp_path / "none"))
    assert warc.read_archive(spark, str(tmp_path / "none")).count() == 0


def test_most_pages_are_segmented(spark, tmp_path):
    """With the query's own segment size most pages have continuation records, and each is whole after reassembly."""
    pages, path = spark.read.parquet("/root/testdata/sf0.01/pages.parquet"), str(tmp_path / "all")
    warc.write_archive(pages, path)
    records = warc.read_records(spark, path).where("record_type <> 'revisit'")
    per = [r.n for r in records.groupBy("page_id").agg(F.max(F.coalesce("segment", F.lit(1))).alias("n")).collect()]
    assert sum(n > 1 for n in per) > 0.8 * len(per) and max(per) > 10
    assert records.where("total_length is not null").count() == sum(n > 1 for n in per)
    assert warc.read_archive(spark, path).where("not complete or (payload is not null and digest <> declared_digest)").count() == 0


def test_op8_on_the_table(spark, sf):
    pages = {r.page_id: (r.html or "").encode() for r in spark.read.parquet(f"{sf}/pages.parquet").collect()}
    first = {}
    for i in sorted(pages):
        first.setdefault(pages[i], i)
    out = queries.op8_warc(spark, sf).collect()
    assert {r.page_id: (r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in out} == {
        i: (len(p), base64.b32encode(hashlib.sha1(p).digest()).decode(), "response" if first[p] == i else "revisit", None if first[p] == i else first[p]) for i, p in pages.items()
    }


def test_pipeline(spark, sf):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language", "line_dedup", "near_dedup", "decontaminate", "tokens"]
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs.limit(0), sf).count() == 0
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    now = docs
    for name, stage in corpus_pipeline.STAGES:
        before = [(r.doc_id, r.text) for r in now.collect()]
        out = stage(spark, now, sf)
        if name == "tokens":
            assert out.where("not exact").count() == 0 and out.count() == len(before)
            break
        rows = [(r.doc_id, r.text) for r in out.collect()]
        assert out.dtypes == docs.dtypes
        if name == "line_dedup":
            assert sorted(rows) == sorted((i, t) for i, _, t in brute_lines(before))
        elif name == "near_dedup":
            want = brute_components(before, 80, 5)
            assert sorted(i for i, _ in rows) == sorted(i for i in want if want[i][1] == i)
        elif name == "decontaminate":
            assert sorted(i for i, _ in rows) == sorted(i for i, t in before if not brute_hits(t, items)[1])
        else:
            assert len(rows) > 0.9 * len(before)
        now = spark.createDataFrame(out.collect(), out.schema)


def test_blocks_of_large_buckets(docs, monkeypatch):
    """All buckets as blocks of a few nodes: the components stay the same."""
    monkeypatch.setattr(near_dup, "SMALL_BUCKET", 1)
    monkeypatch.setattr(near_dup, "BLOCK_NODES", 7)
    r = random.Random(11)
    base = [r.choice(WORDS) for _ in range(100)]
    rows = []
    for i in range(120):
        words = list(base)
        for _ in range(r.randint(0, 9)):
            words[r.randrange(100)] = f"x{i}"
        rows.append((i, " ".join(words)))
    out = near_dup.near_components(docs(rows + corpus(12)[:8]), percent=85, size=3).collect()
    assert {x.doc_id: (x.n_shingles, x.component_id) for x in out} == brute_components(rows + corpus(12)[:8], 85, 3)


def test_shared_counts():
    r = np.random.default_rng(5)
    sets = [np.unique(r.integers(0, 90, r.integers(0, 60)).astype(np.uint64)) for _ in range(9)]
    got = near_dup.shared_counts(sets[:4], sets[4:])
    assert got.tolist() == [[len(np.intersect1d(a, b)) for b in sets[4:]] for a in sets[:4]]
    assert near_dup.shared_counts(sets[:1], [sets[0][:0]]).tolist() == [[0]]
