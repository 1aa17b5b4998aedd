"""Edge cases, plans and invariants of the sorts."""

import math
import random
import struct

import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from spillway.functions import keys, measures
from spillway.operators import exchange, kernels, merge, runs, splitters, validate
from spillway.operators.onepass import addressed, one_pass_parallel, record_session, scan_plan
from spillway.operators.twopass import sliced, two_pass_local, two_pass_parallel, two_pass_typed
from spillway.plans import budget, stripes
from spillway.plans.sortplan import SortPlan
from spillway.queries import workloads
from spillway.sources import store
from spillway.sources.store import fresh
from spillway.sources.striped import listed
from spillway.sources.tables import INPUTS, LINEITEM, input_slices, sort_input


def rows_of(spark, values):
    """(key, p56, tie) rows from hex keys of 20 digits."""
    df = spark.createDataFrame([(k, i) for i, k in enumerate(values)], "key string, tie int")
    return df.withColumn("p56", keys.p56("key"))


def ranks(df):
    return [(r.key, r.tie) for r in sorted(df.collect(), key=lambda r: r["rank"])], sorted(r["rank"] for r in df.collect())


RANDOM = [f"{random.Random(i).getrandbits(80):020x}" for i in range(300)]
CASES = {
    "empty": [],
    "one": ["0" * 20],
    "equal": ["7" * 20] * 50,
    "ascending": sorted(RANDOM),
    "descending": sorted(RANDOM, reverse=True),
    "suffix": [f"abcdefabcdefabcd{i:04x}" for i in (5, 3, 9, 3, 0)],
    "random": RANDOM,
    "few": [RANDOM[i % 3] for i in range(200)],
}


@pytest.mark.parametrize("case", sorted(CASES))
@pytest.mark.parametrize("kernel", ["prefix", "global", "bucket", "radix", "rowswap"])
def test_kernels_on_edge_cases(spark, case, kernel):
    values = CASES[case]
    got, places = ranks(one_pass_parallel(rows_of(spark, values), ("tie",), 4, kernel=kernel))
    assert got == sorted((k, i) for i, k in enumerate(values))
    assert places == list(range(1, len(values) + 1))


@pytest.mark.parametrize("p_count", [1, 2, 3, 8, 32])
@pytest.mark.parametrize("b", [0, 4])
def test_destinations(spark, p_count, b):
    values = CASES["random"][:20]
    got, _ = ranks(one_pass_parallel(rows_of(spark, values), ("tie",), p_count, b=b))
    assert got == sorted((k, i) for i, k in enumerate(values))


@pytest.mark.parametrize("mode", ["synchronous", "interleaved", "threaded", "hybrid"])
def test_modes_agree(spark, mode):
    got, _ = ranks(one_pass_parallel(rows_of(spark, CASES["random"]), ("tie",), 4, mode=mode))
    assert got == sorted((k, i) for i, k in enumerate(CASES["random"]))


@pytest.mark.parametrize("n", [1, 2, 5])
@pytest.mark.parametrize("kernel", ["frontier", "heap", "resort"])
@pytest.mark.parametrize("case", ["random", "few", "equal"])
def test_merges(spark, n, kernel, case):
    values = CASES[case]
    df = addressed(rows_of(spark, values).withColumn("run_id", F.pmod("tie", F.lit(n)).cast("int")), 2)
    listed = runs.create_runs(df, ("tie",), 2, n, fresh(spark, "t"))
    got, places = ranks(merge.merge_runs(listed, ("tie",), 2, kernel=kernel, chunk_bytes=300))
    assert got == sorted((k, i) for i, k in enumerate(values)) and places == list(range(1, len(values) + 1))
    assert listed.agg(F.sum("n")).first()[0] == len(values)


def test_cascade(spark):
    values = CASES["random"]
    df = addressed(rows_of(spark, values).withColumn("run_id", F.pmod("tie", F.lit(23)).cast("int")), 2)
    listed = runs.create_runs(df, ("tie",), 2, 23, fresh(spark, "t"))
    got, _ = ranks(merge.merge_cascade(listed, ("tie",), 2, 3, chunk_bytes=200))
    assert got == sorted((k, i) for i, k in enumerate(values))


def test_frontier_memory_and_ties():
    """Ties across batch edges, runs that end at different times, and never more than two batches of a run held."""
    r = random.Random(1)
    tables = [sorted((r.randrange(5), i * 1000 + j) for j in range(r.randrange(0, 60))) for i in range(7)]
    sources = [iter([pa.record_batch({"key": [k for k, _ in t[a : a + 4]], "tie": [v for _, v in t[a : a + 4]]}) for a in range(0, len(t), 4)]) for t in tables]
    out = [tuple(row.values()) for table in merge.frontier_merge(sources, ["key", "tie"]) for row in table.to_pylist()]
    assert out == sorted(x for t in tables for x in t)


def test_batches_have_bytes(spark):
    path = fresh(spark, "t")
    spark.range(20_000).select("id", F.repeat(F.md5(F.col("id").cast("string")), 4).alias("v")).coalesce(1).write.parquet(path)
    (file,) = [r.path for r in spark.read.format("binaryFile").option("pathGlobFilter", "*.parquet").load(path).select("path").collect()]
    batches = list(merge.batches_of(file, 64 << 10))
    assert sum(b.num_rows for b in batches) == 20_000 and len(batches) > 20
    assert max(b.nbytes for b in batches) < 2 * (64 << 10)


def counted(df, seen):
    """``df``, counting the rows that are read."""

    def count(batches):
        for b in batches:
            seen.add(b.num_rows)
            yield b

    return df.mapInArrow(count, df.schema)


@pytest.mark.parametrize("r", [1, 4, 17, 300])
@pytest.mark.parametrize("overlap", [frozenset(), frozenset({"read_send"})])
def test_each_record_is_read_once_to_make_runs(spark, sf, r, overlap):
    df, seen = sort_input(spark, sf, "orders"), spark.sparkContext.accumulator(0)
    listed = runs.create_runs(addressed(counted(df, seen), 2), ("o_orderkey",), 2, r, fresh(spark, "t"), pipelined=bool(overlap))
    assert seen.value == df.count() == listed.agg(F.sum("n")).first()[0]
    per = [x.n for x in listed.groupBy("run_id").agg(F.sum("n").alias("n")).collect()]
    assert len(per) >= 0.98 * r and max(per) <= 3 * 1_500 / r + 12


def test_slices_are_read_once_and_apart(spark, sf):
    seen = [spark.sparkContext.accumulator(0) for _ in range(4)]
    slices = input_slices(spark, sf, "orders", 4)
    assert len(slices) == 4 and sum(s.count() for s in slices) == 1_500
    listed = runs.create_runs([addressed(counted(s, a), 2) for s, a in zip(slices, seen, strict=True)], ("o_orderkey",), 2, 8, fresh(spark, "t"), at_once=2)
    assert [a.value for a in seen] == [s.count() for s in slices] and listed.select("run_id").distinct().count() == 8
    got = merge.merge_runs(listed, ("o_orderkey",), 2).select("o_orderkey", "rank")
    assert got.exceptAll(one_pass_parallel(sort_input(spark, sf, "orders"), ("o_orderkey",), 2).select("o_orderkey", "rank")).isEmpty()


def test_file_groups():
    assert runs.input_slices([(c, 10) for c in "abcdef"], 3) == [["a", "b"], ["c", "d"], ["e", "f"]]
    assert runs.input_slices([("a", 1)], 5) == [["a"]] and runs.input_slices([], 3) == []
    assert sum(runs.input_slices([(c, ord(c)) for c in "abcdefghij"], 4), []) == list("abcdefghij")


def test_the_manifest_comes_from_footers(spark):
    df = addressed(rows_of(spark, RANDOM).withColumn("run_id", F.pmod("tie", F.lit(3)).cast("int")), 2)
    path = fresh(spark, "t")
    listed = runs.create_runs(df, ("tie",), 2, 3, path)
    want = df.groupBy("run_id", "dest").agg(F.count("*").alias("n"), F.min("key").alias("a"), F.max("key").alias("z")).collect()
    assert sorted((r.run_id, r.dest, r.n, r.min_key, r.max_key) for r in listed.collect()) == sorted(map(tuple, want))
    assert sorted(listed.collect()) == sorted(runs.manifest(spark, path, 2, 3).collect())


def test_merges_in_levels_when_memory_is_short(spark, monkeypatch):
    taken = []
    whole = merge.merge_cascade
    monkeypatch.setattr(merge, "merge_cascade", lambda *a, **k: taken.append(a[3]) or whole(*a, **k))
    df = addressed(rows_of(spark, RANDOM), 2)
    listed = runs.create_runs(df, ("tie",), 2, 20, fresh(spark, "t"))
    for memory, fan_in in ((1_201, [4]), (30_000, [])):
        taken.clear()
        got, places = ranks(merge.merge_runs(listed, ("tie",), 2, chunk_bytes=300, memory=memory))
        assert got == sorted((k, i) for i, k in enumerate(RANDOM)) and places == list(range(1, len(RANDOM) + 1)) and taken == fan_in


def test_a_plan_does_what_it_prints(spark, sf, monkeypatch):
    df = sort_input(spark, sf, "orders")
    plan = SortPlan.choose(df, ["key"], ["o_orderkey"], budget=600, p_count=2, uniform=True, b_m=2, b_c=2)
    assert plan.passes == 2 and plan.runs > plan.fan_in and "levels" in plan.explain()
    taken = []
    whole = merge.merge_cascade
    monkeypatch.setattr(merge, "merge_cascade", lambda *a, **k: taken.append(a[3]) or whole(*a, **k))
    assert plan.run(df).select("o_orderkey", "rank").exceptAll(one_pass_parallel(df, ("o_orderkey",), 2).select("o_orderkey", "rank")).isEmpty()
    assert taken == [plan.fan_in]
    assert budget.merge_levels(40, 6) == 3 and budget.merge_levels(6, 6) == 1


def test_typed_two_pass_with_nulls_and_ties(spark):
    rows = [(None if i % 7 == 0 else f"k{i % 5}", float("nan") if i % 11 == 0 else i % 3 / 2, i) for i in range(400)]
    df = spark.createDataFrame(rows, "k string, d double, i int").repartition(3)
    for by in (("k", "i"), ("d", "i"), ("k", "d", "i")):
        got = [r.i for r in two_pass_typed(df, by, 3, runs=5, chunk_bytes=200).orderBy("rank").collect()]
        assert got == [r.i for r in df.orderBy(*by).collect()]


def test_prefetching_hands_errors_on():
    def bad():
        yield pa.record_batch({"key": [1]})
        raise OSError("gone")

    with pytest.raises(OSError):
        list(merge.prefetched(bad(), 1))


def test_two_pass_equals_one_pass(spark, sf):
    df = sort_input(spark, sf, "lineitem")
    want = one_pass_parallel(df, LINEITEM, 4).select(*LINEITEM, "rank")
    for overlap in (frozenset(), frozenset({"read_send", "read_write"})):
        assert two_pass_parallel(df, LINEITEM, 4, runs=3, overlap=overlap).select(*LINEITEM, "rank").exceptAll(want).isEmpty()
    assert two_pass_local(df, LINEITEM, runs=2).select(*LINEITEM, "rank").exceptAll(want).isEmpty()


def test_a_null_or_wrong_destination_stops_the_job(spark):
    df = spark.createDataFrame([(None,), (1,)], "dest int")
    with pytest.raises(Exception, match="no destination"):
        exchange.send(df, 4).collect()


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_one_exchange_and_no_single_partition(spark, sf):
    ordered = one_pass_parallel(sort_input(spark, sf, "lineitem"), LINEITEM, 8, ranked=False)
    plan = plan_of(ordered)
    assert plan.count("Exchange ") == 1 and "SinglePartition" not in plan
    ranked = plan_of(one_pass_parallel(sort_input(spark, sf, "lineitem"), LINEITEM, 8))
    assert "Window" not in ranked and "BroadcastExchange" in ranked


def test_merge_moves_names_only(spark, sf):
    """Below the merge there is one exchange, of file lists; above it nothing moves but the broadcast offsets."""
    df = addressed(sliced(sort_input(spark, sf, "orders"), 2), 2)
    listed = runs.create_runs(df, ("o_orderkey",), 2, 2, fresh(spark, "t"))
    above, _, below = plan_of(merge.merge_runs(listed, ("o_orderkey",), 2)).partition("MapInArrow")
    assert "Exchange shuffle" not in above and "hashpartitioning" not in above and "files" in below


def test_scan_is_pruned(spark, sf):
    plan = plan_of(sort_input(spark, sf, "orders").select("p56"))
    assert "ReadSchema: struct<o_orderkey:bigint>" in plan


def test_bits():
    assert keys.choose_bucket_bits(65_536) == 0 and keys.choose_bucket_bits(65_537) == 1
    assert keys.choose_bucket_bits(32_768, copies=2) == 0 and keys.choose_bucket_bits(32_769, copies=2) == 1
    assert keys.choose_bucket_bits(0) == 0 and keys.choose_bucket_bits(10**9, max_buckets=16) == 4
    with pytest.raises(ValueError):
        keys.key_prefix("p", 30, 32)


def test_bit_identities(spark):
    df = rows_of(spark, RANDOM)
    for p_count in (1, 2, 6, 7, 8, 1000):
        for r in df.select("key", keys.bit_destination("p56", p_count).alias("d")).collect():
            assert r.d == int(r.key[:14], 16) * p_count >> 56
    dest, bucket, prefix = keys.two_level_address("p56", 8, 4)
    for r in df.select("key", dest.alias("d"), bucket.alias("b"), prefix.alias("p")).collect():
        bits = f"{int(r.key[:14], 16):056b}"
        assert (r.d, r.b, r.p) == (int(bits[:3], 2), int(bits[3:7], 2), int(bits[7:39], 2))


def test_double_keys(spark):
    values = [None, math.nan, math.inf, -math.inf, -0.0, 0.0, 5e-324, -5e-324, 1.5, -1.5]
    out = {struct.pack("d", r.v) if r.v is not None else None: r.k for r in spark.createDataFrame([(v,) for v in values], "v double").select("v", keys.from_double("v").alias("k")).collect()}
    order = [-math.inf, -1.5, -5e-324, 0.0, 5e-324, 1.5, math.inf, math.nan]
    got = [out[struct.pack("d", v)] for v in order]
    assert got == sorted(got) and len(set(got)) == len(got)
    assert out[struct.pack("d", -0.0)] == out[struct.pack("d", 0.0)] and out[None] is None


def test_string_and_time_keys(spark):
    texts = ["", "a", "ab", "b", "zz", "é", "日本語", "😀"]
    out = [r.k for r in spark.createDataFrame([(t,) for t in texts], "t string").select(keys.from_string("t").alias("k")).collect()]
    assert out == sorted(out)
    row = spark.sql("select timestamp_ntz '1969-01-01 00:00:00' as a, timestamp_ntz '2020-01-01' as b").select(keys.from_timestamp("a").alias("a"), keys.from_timestamp("b").alias("b")).first()
    assert 0 < row.a < row.b


def test_splitters_balance_skewed_keys(spark, sf):
    orders = spark.read.parquet(f"{sf}/orders.parquet").select("o_orderkey")
    assert exchange.imbalance(orders.withColumn("dest", keys.bit_destination("o_orderkey", 8)), 8) == 8
    placed = splitters.range_destination(orders, ["o_orderkey"], splitters.sample_splitters(orders, ["o_orderkey"], 8))
    assert exchange.imbalance(placed, 8) <= 1.2
    hot = spark.range(2_000).select(F.lit(1).alias("k"), "id")
    placed = splitters.range_destination(hot, ["k", "id"], splitters.sample_splitters(hot, ["k", "id"], 8))
    assert exchange.imbalance(placed, 8) <= 1.2


def test_splitters_of_small_inputs(spark):
    for n in (0, 1, 3):
        df = spark.range(n)
        placed = splitters.range_destination(df, ["id"], splitters.sample_splitters(df, ["id"], 8))
        assert sorted(r.id for r in exchange.send(placed, 8).collect()) == list(range(n))


def test_samples_are_bounded(spark):
    df = spark.range(200_000).select("id", F.when(F.col("id") % 1_000 == 0, 10_000).otherwise(1).alias("w"), F.lit(0).alias("none"))
    wanted = splitters.sample_size(8)
    drawn = splitters.weighted_sample(df, ["id"], "w", wanted)
    assert drawn.count() <= 2 * wanted and abs(drawn.agg(F.sum("w")).first()[0] / df.agg(F.sum("w")).first()[0] - 1) < 0.2
    placed = splitters.range_destination(df, ["id"], splitters.weighted_splitters(df, ["id"], "none", 8))
    assert exchange.imbalance(placed, 8) <= 1.3


def test_unbalanced_samples_are_drawn_again(spark, monkeypatch):
    df = spark.range(50_000)
    monkeypatch.setattr(splitters, "OVERSAMPLE", 1)
    placed, counts = splitters.balanced_destination(df, ["id"], 8, turns=7)
    assert exchange.imbalance(placed, 8) <= 1.2 and counts.agg(F.sum("n")).first()[0] == 50_000


def test_text_order_agrees_with_the_texts(spark):
    texts = [None, "", "a", "a", "ab", "a" * 10, "a" * 10 + "b", "a" * 10 + "a", "b", "ab" * 9, "é" * 12, "a" * 10]
    df = spark.createDataFrame(list(enumerate(texts)), "id int, text string")
    first = [r.id for r in df.orderBy("text", "id").collect()]
    keyed = df.select("id", F.struct(*splitters.text_order("text", "id", 10)).alias("k"))
    place = {r.id: i for i, r in enumerate(keyed.orderBy("k").collect())}
    k = {r.id: r.k for r in keyed.collect()}
    for x, y in zip(first[:-1], first[1:], strict=True):
        assert k[x] == k[y] or place[x] < place[y]


def test_byte_balance(spark):
    df = spark.range(1_000).select("id", F.when(F.col("id") < 100, 1_000).otherwise(1).alias("w"))
    placed = splitters.range_destination(df, ["id"], splitters.weighted_splitters(df, ["id"], "w", 4))
    sums = [r.s for r in placed.groupBy("dest").agg(F.sum("w").alias("s")).collect()]
    assert max(sums) <= 1.2 * sum(sums) / 4


def test_rotation(spark):
    rows = exchange.exchange_schedule(spark, 5).collect()
    for i in range(5):
        assert sorted(r.dst for r in rows if r.iteration == i) == list(range(5))
    assert len({(r.src, r.dst) for r in rows}) == 25


def test_counting_pass():
    import numpy as np

    digit = np.array([3, 1, 3, 0, 1])
    assert kernels.counting_pass(digit, 4).tolist() == [3, 1, 4, 0, 2]
    assert kernels.tie_groups(np.array([1, 1, 2, 3, 3, 3])) == [(0, 2), (3, 6)]


@pytest.mark.parametrize("limit", [1, 47, 104, 224, 195])
def test_memory_search(limit):
    found, trace = budget.estimate_budget(budget.simulated_probe(limit * budget.MB))
    assert found == limit * budget.MB and trace[0].step == 1
    mapped, _ = budget.estimate_budget(budget.simulated_probe(limit * budget.MB), mode="mapped")
    assert mapped == int(0.9 * found)


def test_nothing_fits():
    assert budget.estimate_budget(lambda _: 0.1)[0] == 0


def test_run_plans():
    p = budget.plan_runs(1_000, 1_000_000, 1, 1, 100)
    assert (p.run_len, p.runs, p.feasible, p.cascade) == (9_500, 1, True, False)
    p = budget.plan_runs(2_400_000, 93_000_000)
    assert p.runs == -(-2_400_000 // p.run_len) and p.feasible and not p.cascade
    assert budget.plan_runs(10**8, 42_000_000).cascade
    assert budget.choose_passes(100, 10, 10) == 1 and budget.choose_passes(101, 10, 10) == 2
    assert budget.plan_io(100, 2) == 400


def test_executor_budget(spark):
    assert budget.executor_budget(spark) > budget.MB


def test_overlap_and_layout():
    assert budget.layout_for("synchronous", "synchronous", 4) == {"input": 4, "runs": 4, "output": 4, "slowed": "none"}
    assert budget.layout_for("synchronous", "pipelined", 4)["slowed"] == "create"
    assert budget.overlap_advice(4.15, 8, 36) == "read_send,read_write" and budget.overlap_advice(13.0, 8, 36) == "read_send" and budget.overlap_advice(20.5, 8, 36) == "none"


def test_stripes(spark, tmp_path):
    rates = stripes.effective_rates([5.5, 5.5, 6.5, 6.5], [[0, 1], [2, 3]], [8.3, 13.0])
    assert rates == [4.15, 4.15, 6.5, 6.5]
    assert stripes.solve_factors(rates) == [2, 2, 3, 3]
    assert stripes.solve_factors([5.0, 5.0]) == [1, 1]
    assert abs(stripes.predicted([2, 2, 3, 3], rates) - 20.75) < 1e-9 and abs(stripes.predicted([1] * 4, rates) - 16.6) < 1e-9
    layout = stripes.StripeLayout(10, ((f"{tmp_path}/a", 1), (f"{tmp_path}/b", 2)))
    for _ in range(2):  # the second write takes the first one's place
        stripes.write_striped(spark.range(1, 101).withColumnRenamed("id", "rank"), layout)
    assert [spark.read.parquet(*f).count() for f in listed(layout.roots)] == [40, 60] and len(list((tmp_path / "a").glob("*.parquet"))) == len(listed(layout.roots)[0])
    assert sorted(r["rank"] for r in stripes.read_striped(spark, layout).collect()) == list(range(1, 101))


def test_a_failed_striped_write_keeps_what_stood_there(spark, tmp_path):
    layout = stripes.StripeLayout(10, ((f"{tmp_path}/a", 1), (f"{tmp_path}/b", 1)))
    stripes.write_striped(spark.range(1, 41).withColumnRenamed("id", "rank"), layout)
    bad = spark.range(1, 41).withColumn("rank", F.when(F.col("id") == 40, F.raise_error(F.lit("lost")).cast("bigint")).otherwise(F.col("id"))).drop("id")
    with pytest.raises(Exception, match="lost"):
        stripes.write_striped(bad, layout)
    assert stripes.read_striped(spark, layout).count() == 40


def test_striped_output_is_written_in_one_job(spark, sf, tmp_path):
    seen = spark.sparkContext.accumulator(0)
    df = counted(sort_input(spark, sf, "orders"), seen).withColumn("rank", F.col("o_orderkey") + 1)
    stripes.write_striped(df, stripes.StripeLayout(10, tuple((f"{tmp_path}/{i}", 1) for i in range(4))))
    assert seen.value == 1_500


def test_calibration_of_writes(spark, tmp_path):
    found = stripes.calibrate_roots(spark, [f"{tmp_path}/{i}" for i in range(2)], [[0, 1]], [10, 10], mode="write", rows=spark.range(10))
    assert len(found["factors"]) == 2 and spark.read.parquet(f"{tmp_path}/0/calibration").count() == 10
    with pytest.raises(ValueError):
        stripes.calibrate_roots(spark, [], [], [], mode="write")


def test_stored_tables_are_cleared(spark):
    at = store.mark(spark)
    df = store.stored(spark.range(5), "t")
    kept = store.held(spark.range(3))
    assert kept.count() == 3 and kept.is_cached
    assert store.clear(spark, at) == 2 and not kept.is_cached
    with pytest.raises(Exception):
        spark.read.parquet(df.inputFiles()[0]).count()


def test_a_cluster_needs_a_shared_folder():
    class Jsc:
        def sc(self):
            return self

        def getCheckpointDir(self):
            return self

        def isDefined(self):
            return False

    class Context:
        _jsc, master = Jsc(), "spark://a:7077"

        def getConf(self):
            return {}

    with pytest.raises(ValueError, match="spark.checkpoint.dir"):
        store.root(type("S", (), {"sparkContext": Context()})())


def test_stage_figures(spark):
    seconds, stages = measures.measured(spark, lambda: measures.put(spark.range(1_000).repartition(3)))
    found = measures.utilisation(seconds, stages, 4)
    assert found["shuffle_bytes"] > 0 and found["spill_bytes"] == 0 and 0 < found["of_cores"] <= 1.5
    assert budget.spill_probe(spark)(budget.MB) > 0.85


def test_ways_of_reading(spark, sf):
    plain, rows = (sort_input(s, sf, "orders") for s in (spark, record_session(spark)))
    assert "ColumnarToRow" in plan_of(plain) and "ColumnarToRow" not in plan_of(scan_plan(rows, "rows"))
    with pytest.raises(ValueError):
        scan_plan(plain, "rows")


def test_phases_of_each_mode(spark, sf):
    rows = workloads.phase_rows(spark, sort_input(spark, sf, "lineitem"))
    assert [(m, p) for m, p, *_ in rows][:4] == [("synchronous", p) for p in ("read", "communicate", "sort", "write")]
    assert {(m, p) for m, p, *_ in rows[4:]} == {(m, p) for m in ("interleaved", "threaded") for p in ("read_communicate", "sort_write")} and all(r[3] > 0 for r in rows)


def test_validation_finds_faults(spark):
    good = spark.createDataFrame([(0, 1, "a"), (0, 2, "b"), (1, 3, "c")], "dest int, rank int, key string")
    bad = spark.createDataFrame([(0, 1, "b"), (0, 2, "a"), (1, 3, "a")], "dest int, rank int, key string")
    assert tuple(validate.order_violations(good, ["key"]).first()) == (0, 0)
    assert tuple(validate.order_violations(bad, ["key"]).first()) == (1, 1)
    assert validate.multiset(good, ["key"]).first() != validate.multiset(bad, ["key"]).first()
    assert validate.multiset(good, ["key"]).first() == validate.multiset(good.repartition(3), ["key"]).first()


def test_inputs_have_unique_orders(spark, sf):
    for name, what in INPUTS.items():
        df = sort_input(spark, sf, name)
        assert df.select(*what.ties).distinct().count() == df.count()


def test_exact_splitters_above_a_million_rows(spark):
    n, p = 5_000_011, 7  # a prime, so that the keys are a permutation of 0..n-1
    df = spark.range(n).select(((F.col("id") * 2_654_435) % n).alias("k"))
    got = {r.part: r.splitter for r in splitters.exact_splitters(df, "k", p).collect()}
    assert got == {i - 1: -(-i * n // p) - 1 for i in range(1, p)}


def run_sources(tables, size):
    schema = pa.schema([("key", pa.string()), ("tie", pa.int64()), ("more", pa.float64())])
    return [iter([pa.RecordBatch.from_pylist([dict(zip(schema.names, row, strict=True)) for row in t[a : a + size]], schema) for a in range(0, len(t), size)]) for t in tables]


@pytest.mark.parametrize("merger", [merge.heap_merge, merge.frontier_merge])
@pytest.mark.parametrize("size", [1, 3, 50])
def test_merges_gather_whole_batches(merger, size):
    """Nulls first, ties in the first column across runs and batches, empty runs; no emitted table is made of single rows."""
    r = random.Random(3)
    nulls_first = lambda row: tuple((v is not None, v) for v in row)
    tables = [sorted(((r.choice([None, "a", "b", f"{r.random()}"]), r.choice([None, r.randrange(4)]), float(i * 1_000 + j)) for j in range(n)), key=nulls_first) for i, n in enumerate((40, 0, 7, 61, 1))]
    out = list(merger(run_sources(tables, size), ["key", "tie", "more"]))
    assert [tuple(row.values()) for t in out for row in t.to_pylist()] == sorted((x for t in tables for x in t), key=nulls_first)
    assert all(t.column(0).num_chunks == 1 for t in out)


def test_levels_are_even_and_the_manifest_is_read_once(spark, monkeypatch):
    """20 runs by 15 take two levels, and so do 20 by 5: the first level has four wide tasks to a destination in place of two, and larger batches from the same memory."""
    assert [budget.least_fan_in(r, f) for r, f in ((20, 15), (4_737, 63), (5, 9), (3, 2), (1, 4))] == [5, 17, 5, 2, 2]
    df = addressed(rows_of(spark, RANDOM), 2)
    path = fresh(spark, "t")
    listed = runs.create_runs(df, ("tie",), 2, 20, path)
    made, whole = [], merge.merged_rows
    monkeypatch.setattr(merge, "merged_rows", lambda *a, **k: made.append((a[3], k["chunk_bytes"])) or whole(*a, **k))
    got, places = ranks(merge.merge_runs(listed, ("tie",), 2, chunk_bytes=300, memory=15 * 300 + 1))
    assert got == sorted((k, i) for i, k in enumerate(RANDOM)) and places == list(range(1, len(RANDOM) + 1))
    assert made == [(8, 900), (2, 900)]
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)
    assert listed.agg(F.sum("n")).first()[0] == len(RANDOM)


def test_kernels_clean_up_and_merge_in_few_steps(monkeypatch):
    """Ties of a bucket are put in order in one call and not group by group; the row swaps of a level are one step, and both give the whole order."""
    r = random.Random(5)
    key = [f"{r.choice((0, r.getrandbits(12))) << 68 | r.getrandbits(2):020x}" for _ in range(3_000)]
    tie = r.sample(range(3_000), 3_000)
    table = pa.table({"key": key, "p56": [int(k[:14], 16) for k in key], "prefix32": [int(k[:8], 16) for k in key], "tie": [None if t == 7 else t for t in tie]})
    table = pa.concat_tables([table.slice(a, 700) for a in range(0, 3_000, 700)])
    want = sorted(zip(key, table.column("tie").to_pylist(), strict=True), key=lambda x: (x[0], x[1] is not None, x[1] or 0))
    calls, whole = [], kernels.full_order
    monkeypatch.setattr(kernels, "full_order", lambda *a: calls.append(1) or whole(*a))
    for kernel in (lambda t: kernels.radix_order(t, ("tie",), 11, 2), lambda t: kernels.swapped(t, ("tie",))):
        out = kernel(table)
        assert list(zip(out.column("key").to_pylist(), out.column("tie").to_pylist(), strict=True)) == want
        assert len(calls) == 1
        calls.clear()


def test_the_kernel_sweep_reads_its_table_once(spark, sf, monkeypatch):
    read, whole = [], workloads.lineitem
    monkeypatch.setattr(workloads, "lineitem", lambda *a: read.append(1) or whole(*a))
    out = workloads.QUERIES["kernel_sweep"](spark, sf).collect()
    assert len(out) == 15 and len({(r["size"], r["n"], r["checksum"]) for r in out}) == 3 and len(read) == 1
