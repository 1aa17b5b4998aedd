"""Benchmark decontamination with suffix arrays over shards of the corpus.

Every slice of documents that a worker reads is a shard. Words become codes of
the benchmark's vocabulary; a word outside it ends a suffix, as nothing that
holds it can match. The shard's suffix array has all suffixes of the remaining
stretches in full order, made by prefix doubling. Each test suffix is found in
it by binary search on its first ``window`` words, which gives an interval of
places; each place is then extended to its longest verbatim match by binary
search among the test suffixes, which stand in full order too. Intervals are
disjoint, so places are never multiplied by the windows they match. No
document leaves its partition, so there is no shuffle.

The benchmark travels in blocks of about ``block_bytes`` of text, one pass
over the corpus for each; a broadcast has some ten bytes for each of them.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spillway.llm.shared import ALNUM_WORDS, WordHasher, bounded_batches, in_slices, mixed, plain

BLOCK_BYTES = 8 << 20

MATCH = "struct<item:string,doc_word:bigint,item_word:bigint,n_words:bigint>"
MATCHES = f"struct<n_words:bigint,hits:array<struct<first:bigint,after:bigint>>,items:array<string>,matches:array<{MATCH}>>"


class Sequence:
    """Codes with a zero after each stretch: lengths of suffixes, and hashes of any part of them."""

    BASE = 0x9E3779B97F4A7C15

    def __init__(self, code: np.ndarray):
        self.code = code
        n = len(code)
        stops = np.flatnonzero(code == 0)
        at = np.arange(n)
        self.run = stops[np.searchsorted(stops, at)] - at if n else at
        with np.errstate(over="ignore"):
            up, down = (np.full(n + 1, base, np.uint64) for base in (self.BASE, pow(self.BASE, -1, 1 << 64)))
            up[0] = down[0] = 1
            self.down = np.multiply.accumulate(down)
            self.total = np.concatenate(([np.uint64(0)], np.cumsum(mixed(code.astype(np.uint64)) * np.multiply.accumulate(up)[:n])))

    def hashes(self, start: np.ndarray, length: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            return (self.total[start + length] - self.total[start]) * self.down[start]

    def first_words(self, start: np.ndarray, k: int) -> np.ndarray:
        """The first ``k`` codes from each start as byte strings that compare as the sequences do; zeros stand behind a suffix's end."""
        if not len(start):
            return np.zeros(0, f"S{4 * k}")
        step = np.arange(k)
        rows = self.code[np.minimum(start[:, None] + step, len(self.code) - 1)]
        rows = np.where(step < self.run[start][:, None], rows, 0).astype(">u4")
        return np.ascontiguousarray(rows).view(f"S{4 * k}").ravel()

    def suffix_array(self, least: int, first: int) -> np.ndarray:
        """All suffixes of stretches of at least ``least`` codes, in order.

        Ranks by the first ``first`` codes are refined by the rank of what
        follows, twice as far each time; only suffixes that are still alike take part.
        """
        edge = np.concatenate(([True], self.code[:-1] == 0)) & (self.code != 0)
        whole = np.repeat(self.run[edge], self.run[edge])  # the length of each code's stretch
        places = np.flatnonzero(self.code != 0)[whole >= least]
        slot = np.zeros(len(self.code), np.int64)
        slot[places] = np.arange(len(places))
        run = self.run[places]
        _, group, count = np.unique(self.first_words(places, first), return_inverse=True, return_counts=True)
        rank = (np.cumsum(count) - count)[group]
        h = first
        while True:
            tied = np.flatnonzero(np.bincount(rank, minlength=len(rank))[rank] > 1) if len(rank) else rank
            if not len(tied) or not (run[tied] > h).any():
                return places[np.argsort(rank, kind="stable")]
            on = run[tied] > h
            after = np.zeros(len(tied), np.int64)
            after[on] = rank[slot[places[tied[on]] + h]] + 1
            order = np.lexsort((after, rank[tied]))
            r, k, i = rank[tied][order], after[order], np.arange(len(tied))
            new = np.concatenate(([True], r[1:] != r[:-1]))
            sub = new | np.concatenate(([True], k[1:] != k[:-1]))
            rank[tied[order]] = r + np.maximum.accumulate(np.where(sub, i, 0)) - np.maximum.accumulate(np.where(new, i, 0))
            h *= 2


def common(a: Sequence, p: np.ndarray, b: Sequence, q: np.ndarray) -> np.ndarray:
    """How many words the suffixes at ``p`` of ``a`` and at ``q`` of ``b`` share."""
    most = np.minimum(a.run[p], b.run[q])
    length = np.zeros(len(p), np.int64)
    for bit in reversed(range(int(most.max(initial=0)).bit_length())):
        longer = length + (1 << bit)
        may = np.flatnonzero(longer <= most)
        same = may[a.hashes(p[may], longer[may]) == b.hashes(q[may], longer[may])]
        length[same] = longer[same]
    return length


@dataclass
class TestSuffixes:
    """The windows of one block of test items, ready for binary search.

    ``by_length`` maps a window's length in words to (sorted distinct keys,
    first entry of each key, places of the entries in full suffix order, number of each key's set of items).
    """

    window: int
    names: list[str]
    vocabulary: np.ndarray
    begin: np.ndarray
    code: np.ndarray
    by_length: dict = field(default_factory=dict)
    sets: list = field(default_factory=list)

    @classmethod
    def build(cls, items: list[tuple[str, str]], window: int) -> TestSuffixes:
        words, at = WordHasher(ALNUM_WORDS)(pa.array([t for _, t in items], pa.string()))
        vocabulary = np.unique(words)
        item_of = np.repeat(np.arange(len(items)), np.diff(at))
        code = np.zeros(len(words) + len(items), np.uint32)
        code[np.arange(len(words)) + item_of] = np.searchsorted(vocabulary, words) + 1
        out = cls(window, [n for n, _ in items], vocabulary, at[:-1] + np.arange(len(items)), code)
        whole = Sequence(code)
        order = whole.suffix_array(1, window)
        length = np.diff(at)
        known: dict[tuple, int] = {}
        for k in np.unique(np.minimum(length, window)).tolist():
            # a window is k words long: all of a short item, any k words of a long one
            mine = order[whole.run[order] >= k] if k else order[:0]
            long = length[out.item_at(mine)]
            mine = mine[(long == k) if k < window else (long >= k)]
            if not len(mine):
                continue
            keys, first, inverse = np.unique(whole.first_words(mine, k), return_index=True, return_inverse=True)
            pairs = np.unique(inverse * len(items) + out.item_at(mine))
            edges = np.searchsorted(pairs // len(items), np.arange(len(keys) + 1))
            held = [tuple((pairs[x:y] % len(items)).tolist()) for x, y in zip(edges[:-1], edges[1:], strict=True)]
            numbers = np.array([known.setdefault(h, len(known)) for h in held])
            out.by_length[k] = keys, np.append(first, len(mine)), mine, numbers
        out.sets = [np.array(h) for h in known]
        return out

    def item_at(self, place: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.begin, place, "right") - 1

    def codes(self, words: np.ndarray) -> np.ndarray:
        """Each word's code, 0 outside the vocabulary."""
        if not len(self.vocabulary):
            return np.zeros(len(words), np.uint32)
        at = np.searchsorted(self.vocabulary, words)
        at[at == len(self.vocabulary)] = 0
        return np.where(self.vocabulary[at] == words, at + 1, 0).astype(np.uint32)


def spread(first: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All members of the ranges first[i] .. first[i]+count[i]-1, and the i of each."""
    owner = np.repeat(np.arange(len(count)), count)
    return first[owner] + np.arange(len(owner)) - np.repeat(np.cumsum(count) - count, count), owner


def longest(shard: Sequence, place: np.ndarray, tests: Sequence, entries: np.ndarray, low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each place the entry in ``entries[low:high]`` (in suffix order) that shares most words with it, and how many."""
    a, b = low.copy(), high.copy()
    while (open_ := np.flatnonzero(a < b)).size:
        middle = (a[open_] + b[open_]) // 2
        p, q = place[open_], entries[middle]
        n = common(shard, p, tests, q)
        below = tests.code[q + n] < shard.code[p + n]  # a zero ends both sequences, so there is always a next code
        a[open_], b[open_] = np.where(below, middle + 1, a[open_]), np.where(below, b[open_], middle)
    left, right = entries[np.maximum(a - 1, low)], entries[np.minimum(a, high - 1)]
    n_left, n_right = common(shard, place, tests, left), common(shard, place, tests, right)
    return np.where(n_left >= n_right, left, right), np.maximum(n_left, n_right)


def shard_matches(tests: TestSuffixes, whole: Sequence, words: np.ndarray, at: np.ndarray) -> tuple[tuple[np.ndarray, ...], tuple[np.ndarray, ...], tuple[np.ndarray, ...]]:
    """(document, word in it, window's length) of all places, (document, set of items) pairs, and (document, word, item, word in item, length) of longest matches."""
    n_docs = len(at) - 1
    doc = np.repeat(np.arange(n_docs), np.diff(at))
    code = np.zeros(len(words) + n_docs, np.uint32)  # a zero after each document
    code[np.arange(len(words)) + doc] = tests.codes(words)
    none = np.zeros(0, np.int64)
    if not tests.by_length or not len(words):
        return (none,) * 3, (none,) * 2, (none,) * 5
    shard = Sequence(code)
    suffixes = shard.suffix_array(min(tests.by_length), tests.window)
    base = at[:-1] + np.arange(n_docs)  # where each document begins in ``code``
    places, lengths, ends, entries, sets = [], [], [], [], []
    for k, (keys, first, own, numbers) in tests.by_length.items():
        here = suffixes[shard.run[suffixes] >= k]
        held = shard.first_words(here, k)
        low, high = np.searchsorted(held, keys, "left"), np.searchsorted(held, keys, "right")
        index, key = spread(low, high - low)
        place = here[index]
        if k == tests.window:
            entry, n = longest(shard, place, whole, own, first[key], first[key + 1])
        else:
            entry, n = own[first[key]], np.full(len(key), k)
        places.append(place)
        lengths.append(np.full(len(place), k))
        entries.append(entry)
        ends.append(place + n)
        d = np.searchsorted(base, place, "right") - 1
        sets.append(np.unique(d * len(tests.sets) + numbers[key]))
    place, length, end, entry = (np.concatenate(x) for x in (places, lengths, ends, entries))
    pair = np.unique(np.concatenate(sets))
    order = np.lexsort((-end, place))
    place, length, end, entry = place[order], length[order], end[order], entry[order]
    d = np.searchsorted(base, place, "right") - 1
    reach = np.maximum.accumulate(end) if len(end) else end
    far = np.concatenate(([True], end[1:] > reach[:-1])) if len(end) else np.zeros(0, bool)  # no match before it covers it
    item = tests.item_at(entry[far])
    matches = d[far], place[far] - base[d[far]], item, entry[far] - tests.begin[item], end[far] - place[far]
    return (d, place - base[d], length), (pair // len(tests.sets), pair % len(tests.sets)), matches


def matches_of(text: pa.Array, hasher: WordHasher, tests: TestSuffixes, whole: Sequence) -> pa.Array:
    words, at = hasher(text)
    n = len(text)
    (d, word, length), (set_doc, number), (m_doc, m_word, item, offset, m_length) = shard_matches(tests, whole, words, at)
    per_doc, per_set, per_match = (np.searchsorted(x, np.arange(n + 1)) for x in (d, set_doc, m_doc))
    hits, items = [], []
    for i in range(n):
        merged: list[list[int]] = []
        a, b = per_doc[i], per_doc[i + 1]
        for s, k in zip(word[a:b].tolist(), length[a:b].tolist(), strict=True):
            if merged and s <= merged[-1][1]:
                merged[-1][1] = max(merged[-1][1], s + k)
            else:
                merged.append([s, s + k])
        hits.append([{"first": s, "after": e} for s, e in merged])
        found = np.unique(np.concatenate([tests.sets[j] for j in number[per_set[i] : per_set[i + 1]]])) if merged else ()
        items.append(sorted({tests.names[j] for j in found}))
    names = np.array([*tests.names, ""], object)
    spans = pa.StructArray.from_arrays(
        [pa.array(names[item], pa.string()), pa.array(m_word, pa.int64()), pa.array(offset, pa.int64()), pa.array(m_length, pa.int64())],
        ["item", "doc_word", "item_word", "n_words"],
    )
    pair = pa.struct([("first", pa.int64()), ("after", pa.int64())])
    return pa.StructArray.from_arrays(
        [pa.array(np.diff(at), pa.int64()), pa.array(hits, pa.list_(pair)), pa.array(items, pa.list_(pa.string())), pa.ListArray.from_arrays(pa.array(per_match.astype(np.int32)), spans)],
        ["n_words", "hits", "items", "matches"],
    )


def searcher(held):
    """An Arrow UDF that searches texts for the test suffixes in the broadcast ``held``."""
    bounded_batches()

    @F.arrow_udf(MATCHES)
    def search(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        hasher, tests = WordHasher(ALNUM_WORDS), held.value
        whole = Sequence(tests.code)
        for batch in batches:
            parts = [matches_of(x, hasher, tests, whole) for x in in_slices(plain(batch))]
            yield pa.concat_arrays(parts) if parts else matches_of(plain(batch), hasher, tests, whole)

    return search


def test_blocks(bench: DataFrame, item_id: str, text: str, window: int, block_bytes: int):
    """Broadcasts of the benchmark's suffixes, each made from about ``block_bytes`` of text at most."""
    items = bench.select(F.coalesce(F.col(item_id).cast("string"), F.lit("")).alias("name"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    total = items.agg(F.sum(F.octet_length("text")).alias("n")).first()["n"] or 0
    n = max(1, -(-total // block_bytes))
    for i in range(n):
        mine = items if n == 1 else items.where(F.pmod(F.xxhash64("name"), F.lit(n)) == i)
        held = TestSuffixes.build([(r["name"], r["text"]) for r in mine.collect()], window)
        yield bench.sparkSession.sparkContext.broadcast(held)


def n_hit(hits: Column) -> Column:
    """How many words a document's disjoint hit ranges hold."""
    return F.aggregate(hits, F.lit(0).cast("bigint"), lambda n, h: n + h["after"] - h["first"])


def contamination(docs: DataFrame, bench: DataFrame, *, doc_id: str = "doc_id", text: str = "text", item_id: str = "item_id", item_text: str = "text", window: int = 10, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """One row per document row: ``doc_id, n_words, n_hit, hits, items, matches``.

    ``hits`` are disjoint word ranges, ``items`` the sorted ids found. ``matches``
    are the longest verbatim matches of each place that no earlier match
    covers, each with one place in the benchmark where it stands. Null text or item text
    has no words; an item of fewer than ``window`` words is one window; a null
    item id reads as the empty string; an item id that stands twice counts once.
    Repeated document rows each get their row. Other columns are not read.
    """
    blocks = [searcher(held) for held in test_blocks(bench, item_id, item_text, window, block_bytes)]
    if len(blocks) == 1:
        found = docs.select(F.col(doc_id).alias("doc_id"), blocks[0](F.col(text)).alias("r")).select("doc_id", "r.*")
        return found.select("doc_id", "n_words", n_hit(F.col("hits")).alias("n_hit"), "hits", "items", "matches")
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("t"), F.sha2(F.coalesce(F.col(text), F.lit("")), 256).alias("sha"))
    union = None
    for search in blocks:
        part = rows.select("doc_id", "sha", search(F.col("t")).alias("r")).select("doc_id", "sha", "r.*")
        # copies of one row have the same answer; how many there are is counted in each pass
        part = part.groupBy("doc_id", "sha").agg(F.count("*").alias("copies"), *(F.first(c).alias(c) for c in ("n_words", "hits", "items", "matches")))
        union = part if union is None else union.unionByName(part)
    whole = union.groupBy("doc_id", "sha").agg(F.first("copies").alias("copies"), F.first("n_words").alias("n_words"), *(F.flatten(F.collect_list(c)).alias(c) for c in ("hits", "items", "matches")))
    empty = F.array().cast("array<struct<first:bigint,after:bigint>>")

    def join(done: Column, h: Column) -> Column:
        last = F.element_at(done, -1)
        apart = (F.size(done) == 0) | (F.try_element_at(done, F.lit(-1))["after"] < h["first"])
        grown = F.concat(F.slice(done, 1, F.size(done) - 1), F.array(F.struct(last["first"].alias("first"), F.greatest(last["after"], h["after"]).alias("after"))))
        return F.when(apart, F.concat(done, F.array(h))).otherwise(grown)

    bare = F.array().cast(f"array<{MATCH}>")
    upto = lambda m: m["doc_word"] + m["n_words"]

    def uncovered(done: Column, m: Column) -> Column:
        return F.when((F.size(done) > 0) & (upto(F.try_element_at(done, F.lit(-1))) >= upto(m)), done).otherwise(F.concat(done, F.array(m)))

    def by_place(x: Column, y: Column) -> Column:
        key = lambda m: F.struct(m["doc_word"].alias("a"), (-m["n_words"]).alias("b"), m["item"].alias("c"), m["item_word"].alias("d"))
        return F.when(key(x) < key(y), -1).when(key(x) > key(y), 1).otherwise(0)

    whole = whole.withColumn("matches", F.aggregate(F.array_sort("matches", by_place), bare, uncovered))
    whole = whole.withColumn("hits", F.aggregate(F.array_sort("hits"), empty, join)).withColumn("items", F.array_sort(F.array_distinct("items")))
    whole = whole.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("copies"))))
    return whole.select("doc_id", "n_words", n_hit(F.col("hits")).alias("n_hit"), "hits", "items", "matches")


def decontaminate(docs: DataFrame, bench: DataFrame, *, text: str = "text", item_id: str = "item_id", item_text: str = "text", window: int = 10, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """``docs`` without the rows in which a benchmark window occurs; all columns and other rows stay as they are."""
    for held in test_blocks(bench, item_id, item_text, window, block_bytes):
        docs = docs.where(F.size(searcher(held)(F.col(text))["items"]) == 0)
    return docs
