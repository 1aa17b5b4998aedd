"""Near-duplicate documents by SetSketch registers, confirmed on full shingle sets.

A document's set holds the hashes of its word shingles. Documents with equal
sets become one node at once. A node's sketch has registers with the truncated
logarithms of minima of exponential variables; registers of unions are maxima,
and two registers agree about as often as the sets do. Bands of registers give
buckets. Pairs from buckets are first judged by the maximum-likelihood joint
estimate of their similarity, then confirmed on the full sets, and links
become components by alternating stars.

No bucket is ever expanded into all of its pairs at once. First each node is
tried against the leader it shares most buckets with, then one node of each
component in a bucket against one of the bucket's largest. A bucket that has
become one component is done, so copies cost about one pair each. Of the rest,
small buckets give their pairs across components; large ones are dealt into
blocks of bounded size, and each pair of blocks is compared inside one task,
which returns only links that join components. So no pair that might join two
components of a bucket is skipped.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from spillway.llm.shared import HOT_ROWS, SPACE_WORDS, WordHasher, bitmap_of, dealt_join, free_names, in_bitmap, in_slices, mixed, plain, stored

#: Sketch: logarithm base, rate and number of register values.
BASE, RATE, TOP = 1.001, 20.0, 65_535
#: A band layout misses a pair at the threshold with at most this probability, with at most this many registers.
MISS, MOST_REGISTERS = 1e-6, 360
#: An estimate may fall short of the threshold by this many standard deviations.
SIGMAS = 6.0
#: Buckets of at most this many nodes give pairs; others give blocks of at most so many nodes and bytes of sets on average.
SMALL_BUCKET, BLOCK_NODES, BLOCK_BYTES = 16, 640, 8 << 20
#: Shingles that a block compares at once.
COLUMNS = 2_048
#: Rows that reach a Python worker at once: texts, sketches, pairs of whole sets.
TEXT_ROWS, SKETCH_ROWS, PAIR_ROWS = 500, 1_000, 200
#: Bytes of text whose words are hashed at once.
SLICE_BYTES = 1 << 18


@dataclass(frozen=True)
class Layout:
    """How many bands of how many registers; longer bands where the threshold allows."""

    percent: int
    size: int
    rows: int
    bands: int

    @classmethod
    def of(cls, percent: int, size: int) -> Layout:
        s, best = percent / 100, None
        for rows in range(1, 33):
            bands = math.ceil(math.log(MISS) / math.log1p(-(s**rows))) if s < 1 else 1
            if best is None or rows * bands <= MOST_REGISTERS:
                best = cls(percent, size, rows, bands)
        return best

    @property
    def registers(self) -> int:
        return self.rows * self.bands


def shingle_sets(text: pa.Array, hasher: WordHasher, size: int) -> Iterator[np.ndarray]:
    """The sorted distinct 64-bit hashes of each text's shingles of ``size`` words; with fewer words, of all of them."""
    words, at = hasher(text)
    factor = mixed(np.arange(1, size + 1, dtype=np.uint64)) | np.uint64(1)
    n = max(0, len(words) - size + 1)
    with np.errstate(over="ignore"):
        total = np.zeros(n, np.uint64)
        for j in range(size):
            total += words[j : j + n] * factor[j]
        total = mixed(total)
        for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
            if b - a >= size:
                yield np.unique(total[a : b - size + 1])
            elif b > a:
                yield mixed(np.array([(words[a:b] * factor[: b - a]).sum() + np.uint64(b - a)], np.uint64))
            else:
                yield total[:0]


def multipliers(m: int) -> tuple[np.ndarray, np.ndarray]:
    seed = mixed(np.arange(1, 2 * m + 1, dtype=np.uint64))
    return (seed[:m] >> np.uint64(32)).astype(np.uint32) | np.uint32(1), (seed[m:] >> np.uint64(32)).astype(np.uint32)


def registers(shingles: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The SetSketch registers of a set that isn't empty."""
    h = (shingles >> np.uint64(32)).astype(np.uint32)
    least = np.full(len(a), 0xFFFFFFFF, np.uint32)
    with np.errstate(over="ignore"):
        for i in range(0, len(h), 1024):
            np.minimum(least, ((h[None, i : i + 1024] ^ b[:, None]) * a[:, None]).min(axis=1), out=least)
    x = -np.log1p(-(least + 0.5) / 2**32) / RATE
    return np.clip(np.floor(1 - np.log(x) / math.log(BASE)), 0, TOP).astype(np.uint16)


def sketcher(layout: Layout):
    """An Arrow UDF text -> (n, digest of the set, registers); an empty set has neither digest nor registers."""

    @F.arrow_udf("struct<n:bigint,digest:binary,registers:binary>")
    def sketch(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        hasher, (a, b) = WordHasher(SPACE_WORDS), multipliers(layout.registers)
        for batch in batches:
            for part in in_slices(plain(batch), SLICE_BYTES):
                n, digest, regs = [], [], []
                for s in shingle_sets(part, hasher, layout.size):
                    n.append(len(s))
                    digest.append(xxhash.xxh3_128_digest(s.tobytes()) if len(s) else None)
                    regs.append(registers(s, a, b).tobytes() if len(s) else None)
                yield pa.StructArray.from_arrays([pa.array(n, pa.int64()), pa.array(digest, pa.binary()), pa.array(regs, pa.binary())], ["n", "digest", "registers"])

    return sketch


def set_maker(size: int):
    """An Arrow UDF text -> (digest, the whole set as sorted 64-bit numbers)."""

    @F.arrow_udf("struct<digest:binary,shingles:binary>")
    def make(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        hasher = WordHasher(SPACE_WORDS)
        for batch in batches:
            for part in in_slices(plain(batch), SLICE_BYTES):
                sets = [s.tobytes() for s in shingle_sets(part, hasher, size)]
                yield pa.StructArray.from_arrays([pa.array([xxhash.xxh3_128_digest(s) if s else None for s in sets], pa.binary()), pa.array(sets, pa.binary())], ["digest", "shingles"])

    return make


def band_keys(layout: Layout):
    """An Arrow UDF registers -> one bucket key per band."""

    @F.arrow_udf("array<bigint>")
    def keys(regs: pa.Array) -> pa.Array:
        r = np.frombuffer(b"".join(regs.to_pylist()), np.uint16).reshape(len(regs), layout.bands, layout.rows).astype(np.uint64)
        with np.errstate(over="ignore"):
            h = np.broadcast_to(mixed(np.arange(1, layout.bands + 1, dtype=np.uint64)), r.shape[:2]).copy()
            for j in range(layout.rows):
                h = mixed(h + r[:, :, j] * np.uint64(0x9E3779B97F4A7C15))
        flat = h.view(np.int64).ravel()
        return pa.ListArray.from_arrays(pa.array(np.arange(len(regs) + 1, dtype=np.int32) * layout.bands), pa.array(flat))

    return keys


def joint_estimate(greater: np.ndarray, smaller: np.ndarray, equal: np.ndarray, n_a: np.ndarray, n_b: np.ndarray) -> np.ndarray:
    """Similarities that maximise the likelihood of the register comparisons, given both set sizes."""
    u, v = n_a / (n_a + n_b), n_b / (n_a + n_b)

    def p(x: np.ndarray) -> np.ndarray:
        return np.clip(-np.log1p(-np.clip(x, 0, 1) * (BASE - 1) / BASE) / math.log(BASE), 1e-12, 1)

    def likelihood(j: np.ndarray) -> np.ndarray:
        up, down = p(u - v * j), p(v - u * j)
        return greater * np.log(up) + smaller * np.log(down) + equal * np.log(np.clip(1 - up - down, 1e-12, 1))

    low, high = np.zeros(len(u)), np.minimum(u / v, v / u)
    step = (math.sqrt(5) - 1) / 2
    for _ in range(40):
        left, right = high - step * (high - low), low + step * (high - low)
        rising = likelihood(left) < likelihood(right)
        low, high = np.where(rising, left, low), np.where(rising, high, right)
    return (low + high) / 2


def estimator(layout: Layout):
    """An Arrow UDF (registers, registers, n, n) -> estimated similarity."""

    @F.arrow_udf("double")
    def estimate(a: pa.Array, b: pa.Array, n_a: pa.Array, n_b: pa.Array) -> pa.Array:
        out = []
        for i in range(0, len(a), 4096):
            x, y = (np.frombuffer(b"".join(c.slice(i, 4096).to_pylist()), np.uint16).reshape(-1, layout.registers) for c in (a, b))
            sizes = [c.slice(i, 4096).to_numpy(zero_copy_only=False).astype(float) for c in (n_a, n_b)]
            out.append(joint_estimate((x > y).sum(1), (x < y).sum(1), (x == y).sum(1), *sizes))
        return pa.array(np.concatenate(out) if out else np.zeros(0))

    return estimate


@F.arrow_udf(T.LongType())
def shared(a: pa.Array, b: pa.Array) -> pa.Array:
    """How many members two sorted sets share."""
    out = []
    for x, y in zip(a, b, strict=True):
        x, y = (np.frombuffer(v.as_py(), np.uint64) for v in (x, y))
        at = np.searchsorted(y, x)
        at[at == len(y)] = 0
        out.append(int((y[at] == x).sum()) if len(y) else 0)
    return pa.array(out, pa.int64())


def components(edges: DataFrame) -> DataFrame:
    """(node, root) of the graph ``edges`` (a, b), by alternating large and small stars; root is the least node of each component."""
    now = stored(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "star")
    mark = None
    while True:
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        large = stored(large, "star")
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(least, "a").select(F.col("b").alias("x"), "m").where("x <> m").select(F.col("x").alias("a"), F.col("m").alias("b"))
        now = stored(small.unionByName(least.select("a", F.col("m").alias("b"))).distinct(), "star")
        seen = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if seen == mark:
            return now.select(F.col("a").alias("node"), F.col("b").alias("root"))
        mark = seen


def whole_sets(named: DataFrame, texts: DataFrame, layout: Layout) -> DataFrame:
    """(node, shingles) of the nodes ``named`` (node, digest, first), stored; made from texts again, as sketches don't hold them."""
    some = in_bitmap(texts, "doc_id", stored(bitmap_of(named, "first"), "bitmap"))
    made = some.select("doc_id", set_maker(layout.size)(F.col("text")).alias("s")).select("doc_id", "s.*")
    sets = made.join(named, (made.digest == named.digest) & made.doc_id.eqNullSafe(named["first"])).select("node", "shingles")
    return stored(sets, "sets", TEXT_ROWS)


def hot_ends(pairs: DataFrame, end: str) -> DataFrame:
    """The nodes at which so many pairs end that their rows are dealt into parts."""
    return pairs.groupBy(end).agg(F.count("*").alias("n")).where(F.col("n") >= HOT_ROWS).select(end)


def confirmed(pairs: DataFrame, nodes: DataFrame, texts: DataFrame, layout: Layout) -> DataFrame:
    """Of the ``pairs`` (a, b) of nodes those whose full sets are similar enough, stored."""
    side = lambda x: nodes.select(F.col("node").alias(x), F.col("n").alias(f"n_{x}"), F.col("registers").alias(f"r_{x}"))
    s = layout.percent / 100
    least = s - SIGMAS * math.sqrt(s * (1 - s) / layout.registers)
    hot = hot_ends(pairs, "b")
    close = dealt_join(pairs.join(side("a"), "a"), side("b"), ["b"], F.xxhash64("a"), hot).where(F.least("n_a", "n_b") * 100 >= F.greatest("n_a", "n_b") * layout.percent)
    close = stored(close.where(estimator(layout)(F.col("r_a"), F.col("r_b"), F.col("n_a"), F.col("n_b")) >= least).select("a", "b"), "close", SKETCH_ROWS)
    if close.isEmpty():
        return close
    used = close.select(F.col("a").alias("node")).unionByName(close.select(F.col("b").alias("node"))).distinct()
    sets = whole_sets(stored(nodes.join(used, "node").select("node", "digest", "first"), "used"), texts, layout)
    of = lambda x: sets.select(F.col("node").alias(x), F.col("shingles").alias(f"s_{x}"))
    both = dealt_join(close.join(of("a"), "a"), of("b"), ["b"], F.xxhash64("a"), hot).select("a", "b", (F.octet_length("s_a") / 8 + F.octet_length("s_b") / 8).cast("bigint").alias("n"), shared("s_a", "s_b").alias("both"))
    return stored(both.where(F.col("both") * 100 >= (F.col("n") - F.col("both")) * layout.percent).select("a", "b").distinct(), "links", PAIR_ROWS)


def shared_counts(rows: list[np.ndarray], columns: list[np.ndarray]) -> np.ndarray:
    """How many members each set of ``rows`` shares with each of ``columns``."""
    parts = [*rows, *columns]
    owner = np.repeat(np.arange(len(parts)), [len(p) for p in parts])
    names, place, times = np.unique(np.concatenate(parts), return_inverse=True, return_counts=True)
    again = times[place] > 1  # what stands in one set only is shared by none
    owner, place = owner[again], np.unique(place[again], return_inverse=True)[1]
    out = np.zeros((len(rows), len(columns)), np.float32)
    order = np.argsort(place, kind="stable")
    owner, place = owner[order], place[order]
    for low in range(0, int(place[-1]) + 1 if len(place) else 0, COLUMNS):
        a, b = np.searchsorted(place, (low, low + COLUMNS))
        held = np.zeros((len(parts), COLUMNS), np.float32)
        held[owner[a:b], place[a:b] - low] = 1
        out += held[: len(rows)] @ held[len(rows) :].T
    return out.astype(np.int64)


def block_links(comp: np.ndarray, side: np.ndarray, sets: list[np.ndarray], percent: int, one_block: bool) -> list[tuple[int, int]]:
    """Pairs of positions whose sets are similar enough, at most one for each two components that they join."""
    left = np.flatnonzero(side == 0) if not one_block else np.arange(len(side))
    right = np.flatnonzero(side == 1) if not one_block else left
    if not len(left) or not len(right):
        return []
    size = np.array([len(s) for s in sets])
    both = shared_counts([sets[i] for i in left], [sets[i] for i in right])
    union = size[left][:, None] + size[right][None, :] - both
    fits = (both * 100 >= percent * union) & (comp[left][:, None] != comp[right][None, :])
    root: dict[int, int] = {}

    def find(x: int) -> int:
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    out = []
    for i, j in zip(*np.nonzero(fits), strict=True):
        x, y = find(int(comp[left[i]])), find(int(comp[right[j]]))
        if x != y:
            root[y] = x
            out.append((int(left[i]), int(right[j])))
    return out


def block_comparer(percent: int):
    """For a group (key, low, high) of rows (node, comp, block, shingles): the links (a, b) that join components."""

    def compare(table: pa.Table) -> pa.Table:
        low, high = table.column("low")[0].as_py(), table.column("high")[0].as_py()
        sets = [np.frombuffer(s.as_py(), np.uint64) for s in table.column("shingles")]
        side = (table.column("block").to_numpy() == high).astype(int) if low != high else np.zeros(len(sets), int)
        node = table.column("node").to_numpy()
        found = block_links(table.column("comp").to_numpy(), side, sets, percent, low == high)
        ends = [np.array([node[p[k]] for p in found], np.int64) for k in (0, 1)]
        return pa.table({"a": ends[0], "b": ends[1]})

    return compare


def compared_blocks(placed: DataFrame, nodes: DataFrame, texts: DataFrame, layout: Layout) -> DataFrame:
    """Links that join components inside large buckets ``placed`` (key, node, comp, size), stored.

    A bucket of k blocks sends each node to k groups, one for each pair of
    blocks that its own is in; a group holds two blocks at most.
    """
    used = stored(nodes.join(placed.select("node").distinct(), "node").select("node", "digest", "first", "n"), "used")
    sets = whole_sets(used.drop("n"), texts, layout)
    sized = placed.join(used.select("node", "n"), "node")
    blocks = sized.groupBy("key").agg(F.ceil(F.greatest(F.count("*") / BLOCK_NODES, F.sum("n") * 8 / BLOCK_BYTES)).cast("int").alias("blocks"))
    block = F.pmod(F.xxhash64("node"), F.col("blocks").cast("bigint")).cast("int")
    dealt = sized.join(blocks, "key").withColumn("block", block).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    dealt = dealt.select("key", F.least("block", "other").alias("low"), F.greatest("block", "other").alias("high"), "node", "comp", "block")
    return stored(dealt.join(sets, "node").groupBy("key", "low", "high").applyInArrow(block_comparer(layout.percent), "a bigint, b bigint").distinct(), "links")


def relabelled(labels: DataFrame, links: DataFrame) -> DataFrame:
    """``labels`` (node, comp) after joining the components that ``links`` (a, b) connect."""
    if links.isEmpty():
        return labels
    end = lambda x: labels.select(F.col("node").alias(x), F.col("comp").alias(f"c_{x}"))
    edges = dealt_join(links.join(end("a"), "a"), end("b"), ["b"], F.xxhash64("a"), hot_ends(links, "b")).select(F.col("c_a").alias("a"), F.col("c_b").alias("b"))
    roots = components(edges).select(F.col("node").alias("comp"), "root")
    return stored(dealt_join(labels, roots, ["comp"], F.xxhash64("node"), hot_ends(labels, "comp"), "left").select("node", F.coalesce("root", "comp").alias("comp")), "labels")


def linked_nodes(nodes: DataFrame, texts: DataFrame, layout: Layout) -> DataFrame:
    """(node, comp) of all nodes that share a bucket with another."""
    keyed = nodes.select("node", F.explode(band_keys(layout)(F.col("registers"))).alias("key"))
    groups = keyed.groupBy("key").agg(F.min("node").alias("leader"), F.max("node").alias("last"), F.count("*").alias("n")).where("leader <> last")
    groups = stored(groups.select("key", "leader", "n"), "groups", SKETCH_ROWS)
    shared_by = dealt_join(keyed, groups.drop("n"), ["key"], F.xxhash64("node"), groups.where(F.col("n") >= HOT_ROWS))
    buckets = stored(shared_by.select("key", "node", "leader"), "buckets", SKETCH_ROWS)
    votes = buckets.where("node <> leader").groupBy("node", "leader").agg(F.count("*").alias("n"))
    pairs = votes.groupBy("node").agg(F.max_by("leader", F.struct("n", -F.col("leader"))).alias("b")).select(F.col("node").alias("a"), "b")
    labels = stored(buckets.select("node", F.col("node").alias("comp")).distinct(), "labels")
    buckets = buckets.select("key", "node")
    labels = relabelled(labels, confirmed(pairs, nodes, texts, layout))
    placed = spread_buckets(buckets, labels)
    labels = relabelled(labels, confirmed(across_components(placed), nodes, texts, layout))
    placed = spread_buckets(placed.select("key", "node"), labels)
    small = placed.where(F.col("size") <= SMALL_BUCKET).select("key", F.col("node").alias("a"), F.col("comp").alias("c"))
    met = placed.join(small, "key").where("node > a and comp <> c").select(F.col("node").alias("a"), F.col("a").alias("b")).distinct()
    labels = relabelled(labels, confirmed(stored(met, "pairs"), nodes, texts, layout))
    placed = spread_buckets(placed.where(F.col("size") > SMALL_BUCKET).select("key", "node"), labels)
    if not placed.isEmpty():
        labels = relabelled(labels, compared_blocks(placed, nodes, texts, layout))
    return labels


def spread_buckets(buckets: DataFrame, labels: DataFrame) -> DataFrame:
    """(key, node, comp, size) of the buckets whose nodes are in several components, stored."""
    placed = buckets.join(labels, "node")
    spread = placed.groupBy("key").agg(F.min("comp").alias("x"), F.max("comp").alias("y"), F.count("*").alias("size")).where("x <> y").select("key", "size")
    spread = stored(spread, "spread")
    return stored(dealt_join(placed, spread, ["key"], F.xxhash64("node"), spread.where(F.col("size") >= HOT_ROWS)), "placed")


def across_components(placed: DataFrame) -> DataFrame:
    """In each bucket one node of each component against one of the component with most nodes there."""
    ends = placed.groupBy("key", "comp").agg(F.min("node").alias("end"), F.count("*").alias("n"))
    most = stored(ends.groupBy("key").agg(F.max_by(F.struct("comp", "end"), F.struct("n", -F.col("end"))).alias("most"), F.count("*").alias("comps")), "most")
    met = dealt_join(ends, most.drop("comps"), ["key"], F.xxhash64("comp"), most.where(F.col("comps") >= HOT_ROWS)).where(F.col("comp") != F.col("most.comp"))
    return stored(met.select(F.greatest("end", "most.end").alias("a"), F.least("end", "most.end").alias("b")).distinct(), "pairs")


def near_components(docs: DataFrame, *, percent: int = 80, size: int = 5, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document row: ``doc_id, t, n_shingles, component_id, kept``.

    Documents whose sets of ``size``-word shingles have 100 * intersection >=
    ``percent`` * union are linked; ``component_id`` is the smallest id
    reachable. A text without words (null, empty) has an empty set and is its
    own component. ``t`` is the text's hash, which tells apart rows that repeat
    an id with other texts; each such row belongs where its text does. Null ids
    are greater than all others. ``kept`` says that the row has its component's id.
    """
    layout = Layout.of(percent, size)
    texts = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(text).alias("text"))
    rows = stored(texts.select("doc_id", F.xxhash64("text").alias("t"), sketcher(layout)(F.col("text")).alias("s")).select("doc_id", "t", "s.*"), "sketches", TEXT_ROWS)
    some = rows.where("n > 0")
    nodes = some.groupBy("digest").agg(F.min("doc_id").alias("first"), F.max("n").alias("n"), F.first("registers").alias("registers"), F.count("*").alias("copies"))
    nodes = stored(nodes.select(F.monotonically_increasing_id().alias("node"), "*"), "nodes")
    labels = linked_nodes(nodes, texts, layout)
    told = nodes.select("node", "digest", "first").join(labels, "node", "left").select("digest", "first", F.coalesce("comp", "node").alias("comp"))
    told = stored(told, "told")
    least = told.groupBy("comp").agg(F.min("first").alias("component_id"))
    ids = dealt_join(told, least, ["comp"], F.xxhash64("digest"), hot_ends(told, "comp")).select("digest", "component_id")
    out = dealt_join(rows.select("doc_id", "t", "n", "digest"), ids, ["digest"], F.xxhash64("doc_id"), nodes.where(F.col("copies") >= HOT_ROWS), "left")
    component = F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id"))
    return out.select("doc_id", "t", F.col("n").alias("n_shingles"), component.alias("component_id"), F.col("doc_id").eqNullSafe(component).alias("kept"))


def drop_near_copies(docs: DataFrame, *, percent: int = 80, size: int = 5, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` with one document of each component, the one with the smallest id; rows that repeat it stay."""
    found = near_components(docs, percent=percent, size=size, doc_id=doc_id, text=text)
    one, two = free_names(docs, "id", "t")
    kept = stored(found.where("kept").select(F.col("doc_id").alias(one), F.col("t").alias(two)).distinct(), "kept")
    return docs.join(kept, F.col(doc_id).cast("bigint").eqNullSafe(F.col(one)) & (F.xxhash64(F.col(text)) == F.col(two)), "left_semi")
