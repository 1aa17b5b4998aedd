"""Queries of the models, measures and published figures."""

from __future__ import annotations

import time

from pyspark.sql import functions as F

from spillway.functions import measures as m
from spillway.operators import exchange
from spillway.operators.merge import merge_runs
from spillway.operators.onepass import addressed, one_pass_parallel
from spillway.operators.runs import create_runs
from spillway.operators.twopass import two_pass_parallel
from spillway.plans import budget as b
from spillway.plans import stripes
from spillway.queries import workloads
from spillway.queries.sorting import lineitem
from spillway.sources import literals
from spillway.sources.store import fresh
from spillway.sources.tables import INPUTS, LINEITEM, input_slices, load

QUERIES: dict = {}
ORACLE: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLE[name] = sql
        return f

    return add


def literal(v) -> str:
    return "null" if v is None else f"'{v}'" if isinstance(v, str) else f"{v!r}::double" if isinstance(v, float) else str(v)


def values(rows, names: str) -> str:
    return f"(values {', '.join('(' + ', '.join(map(literal, r)) + ')' for r in rows)}) t({names})"


def r2(c, digits=6):
    return F.round(c, digits)


GRID = [(n, mem, bc, bm, chunk) for n in (1_150_000, 2_400_000, 10_000_000) for mem in (42_000_000, 93_000_000) for bc in (1, 2) for bm, chunk in ((1, 524_288), (2, 524_288), (2, 8_388_608))]


@query(
    "plan_runs_sweep",
    f"""with g as (select * from {values(GRID, 'n, memory, b_c, b_m, chunk')}),
        a as (select *, floor(memory * 0.95 / (b_c * 100))::bigint as l from g),
        c as (select *, case when ceil(n * 1.0 / l) > 17 and b_c > 1 then 1 else b_c end as used from a),
        d as (select *, floor(memory * 0.95 / (used * 100))::bigint as run_len from c),
        e as (select *, ceil(n * 1.0 / run_len)::bigint as runs from d)
        select n::bigint as n, memory::bigint as memory, b_c::bigint as b_c, b_m::bigint as b_m, chunk::bigint as chunk, used::bigint as used_b_c, run_len, runs, chunk * runs * b_m < memory as feasible,
               greatest(2, (memory - 1) // (chunk * b_m))::bigint as fan_in, (runs > 17 or chunk * runs * b_m >= memory) as cascade from e""",
)
def plan_runs_sweep(spark, sf_dir):
    rows = []
    for n, mem, bc, bm, chunk in GRID:
        p = b.plan_runs(n, mem, bc, bm, chunk)
        rows.append((n, mem, bc, bm, chunk, p.b_c, p.run_len, p.runs, p.feasible, p.fan_in, p.cascade))
    return spark.createDataFrame(rows, "n bigint, memory bigint, b_c bigint, b_m bigint, chunk bigint, used_b_c bigint, run_len bigint, runs bigint, feasible boolean, fan_in bigint, cascade boolean")


@query(
    "layout_table",
    """select c as create_phase, m as merge_phase, d::int as disks, (case when c = 'synchronous' then d else d / 2 end)::int as input,
              (case when c = 'synchronous' and m = c then d else d / 2 end)::int as runs, (case when m = 'synchronous' then d else d / 2 end)::int as output,
              case when c = m then 'none' when c = 'synchronous' then 'create' else 'merge' end as slowed
       from (values ('synchronous'), ('pipelined')) a(c), (values ('synchronous'), ('pipelined')) b(m), (values (2), (4)) e(d)""",
)
def layout_table(spark, sf_dir):
    rows = []
    for c in ("synchronous", "pipelined"):
        for merge in ("synchronous", "pipelined"):
            for d in (2, 4):
                x = b.layout_for(c, merge, d)
                rows.append((c, merge, d, x["input"], x["runs"], x["output"], x["slowed"]))
    return spark.createDataFrame(rows, "create_phase string, merge_phase string, disks int, input int, runs int, output int, slowed string")


RATES = [(2, 4.15, 8), (4, 13.0, 8), (4, 20.5, 8)]


@query(
    "overlap_advice",
    f"""select disks, rate, nodes, case when 2 * rate + 2 * rate * (nodes - 1) / nodes <= 36 then 'read_send,read_write' when rate + 2 * rate * (nodes - 1) / nodes <= 36 then 'read_send' else 'none' end as advice
        from {values(RATES, 'disks, rate, nodes')}""",
)
def overlap_advice(spark, sf_dir):
    return spark.createDataFrame([(d, r, n, b.overlap_advice(r, n, 36)) for d, r, n in RATES], "disks int, rate double, nodes int, advice string")


@query("stripe_factors", "select * from (values (0, 4.15::double, 2), (1, 4.15::double, 2), (2, 6.5::double, 3), (3, 6.5::double, 3)) t(member, mb_s, factor)")
def stripe_factors(spark, sf_dir):
    rates = stripes.effective_rates([5.5, 5.5, 6.5, 6.5], [[0, 1], [2, 3]], [8.3, 13.0])
    factors = stripes.solve_factors(rates)
    return spark.createDataFrame([(i, r, f) for i, (r, f) in enumerate(zip(rates, factors, strict=True))], "member int, mb_s double, factor int")


LAYOUTS = [("equal", i, f, r) for i, (f, r) in enumerate(((1, 4.15), (1, 4.15), (1, 6.5), (1, 6.5)))] + [("calibrated", i, f, r) for i, (f, r) in enumerate(((2, 4.15), (2, 4.15), (3, 6.5), (3, 6.5)))]


@query("stripe_bandwidth", f"select layout, round(sum(f) / max(f / r), 6)::double as predicted, round(sum(r), 6)::double as peak, round(sum(f) / max(f / r) / sum(r), 6)::double as efficiency from {values(LAYOUTS, 'layout, i, f, r')} group by layout")
def stripe_bandwidth(spark, sf_dir):
    df = spark.createDataFrame(LAYOUTS, "layout string, i int, f int, r double")
    out = df.groupBy("layout").agg((F.sum("f") / F.max(F.col("f") / F.col("r"))).alias("p"), F.sum("r").alias("s"))
    return out.select("layout", r2(F.col("p")).alias("predicted"), r2(F.col("s")).alias("peak"), r2(F.col("p") / F.col("s")).alias("efficiency"))


@query("stripe_calibrate")
def stripe_calibrate(spark, sf_dir):
    base = fresh(spark, "calibrate")
    roots = [f"{base}/root{i}" for i in range(4)]
    rows = load(spark, sf_dir, "orders")
    n = rows.count()
    for r in roots:
        rows.write.parquet(r)
    found = stripes.calibrate_roots(spark, roots, [[0, 1], [2, 3]], [n] * 4)
    return spark.createDataFrame([(i, s, r, f) for i, (s, r, f) in enumerate(zip(found["solo"], found["rates"], found["factors"], strict=True))], "member int, solo double, rate double, factor int")


LIMITS = [(real, mode, limit) for real, plain, mapped in literals.MEMORY for mode, limit in (("plain", int(plain)), ("mapped", int(mapped)))]


@query(
    "memory_search",
    f"""with recursive l as (select real_mb::bigint as real_mb, mode, top::bigint as top from {values(LIMITS, 'real_mb, mode, top')}),
        s as (select real_mb, mode, top, 1 as step, 1::bigint as size, 0::bigint as good, null::bigint as bad from l
              union all
              select real_mb, mode, top, step + 1,
                     case when size <= top then case when bad is null then size * 2 else (size + bad) // 2 end else (good + size) // 2 end,
                     case when size <= top then size else good end, case when size <= top then bad else size end
              from s where case when size <= top then coalesce(bad - size > 1, true) else size - good > 1 end)
        select real_mb, mode, step, size as mb, size <= top as fits from s""",
)
def memory_search(spark, sf_dir):
    rows = []
    for real, mode, limit in LIMITS:
        _, trace = b.estimate_budget(b.simulated_probe(limit * b.MB))
        rows += [(real, mode, s.step, s.size // b.MB, s.fits) for s in trace]
    return spark.createDataFrame(rows, "real_mb bigint, mode string, step int, mb bigint, fits boolean")


@query("memory_budget", f"select real_mb, round(plain_mb * 0.95, 6)::double as plain_used, round(mapped_mb * 0.95, 6)::double as mapped_used, round(mapped_mb / plain_mb, 6)::double as ratio from {values(literals.MEMORY, 'real_mb, plain_mb, mapped_mb')}")
def memory_budget(spark, sf_dir):
    df = literals.memory_estimates(spark)
    return df.select("real_mb", r2(b.usable(F.col("plain_mb"))).alias("plain_used"), r2(b.usable(F.col("mapped_mb"))).alias("mapped_used"), r2(F.col("mapped_mb") / F.col("plain_mb")).alias("ratio"))


BUDGETS = (1_000_000, 100_000, 10_000)


@query("pass_choice", " union all ".join(f"select '{t}' as name, {x} as budget, count(*)::bigint * 100 as bytes, case when count(*) * 100 <= {x}::bigint * 8 then 1 else 2 end as passes, count(*)::bigint * 200 * case when count(*) * 100 <= {x}::bigint * 8 then 1 else 2 end as moved from {t}" for t in INPUTS for x in BUDGETS))
def pass_choice(spark, sf_dir):
    rows = []
    for t in INPUTS:
        size = load(spark, sf_dir, t).count() * b.RECORD_BYTES
        for x in BUDGETS:
            p = b.choose_passes(size, x, 8)
            rows.append((t, x, size, p, b.plan_io(size, p)))
    return spark.createDataFrame(rows, "name string, budget int, bytes bigint, passes int, moved bigint")


@query("phase_bandwidth", f"select disks, phase, round(2 * mb / seconds, 1)::double as mb_s, mb_s as printed from {values(literals.TWO_PASS, 'disks, mb, phase, seconds, mb_s')}")
def phase_bandwidth(spark, sf_dir):
    df = literals.two_pass_single(spark)
    return df.select("disks", "phase", F.round(m.phase_bandwidth(F.col("mb"), F.col("seconds")), 1).alias("mb_s"), F.col("mb_s").alias("printed"))


DELIVERED = [("one_pass_1.6", 1638.4, 1, 60.0), ("two_pass_6.0", 6144.0, 2, 59.3)]


@query("delivered_bandwidth", f"select name, round(2 * passes * mb / seconds, 6)::double as mb_s from {values(DELIVERED, 'name, mb, passes, seconds')}")
def delivered_bandwidth(spark, sf_dir):
    df = spark.createDataFrame(DELIVERED, "name string, mb double, passes int, seconds double")
    return df.select("name", r2(m.delivered_bandwidth(F.col("mb"), F.col("passes"), F.col("seconds"))).alias("mb_s"))


BUS = [("four_disks", 13.0, 11.5, 11.5), ("four_disks_full", 20.5, 20.5, 20.5), ("two_disks", 8.3, 7.3, 7.3)]


@query("bus_load", f"select name, r + s + v as load, r + s + v <= 36 as fits from {values(BUS, 'name, r, s, v')}")
def bus_load(spark, sf_dir):
    load_ = m.bus_load(F.col("r"), F.col("s"), F.col("v"))
    return spark.createDataFrame(BUS, "name string, r double, s double, v double").select("name", load_.alias("load"), (load_ <= 36).alias("fits"))


@query("incore_share", f"select kernel, round(share * 12 / (1 - share), 6)::double as seconds, round(round(share * 12 / (1 - share), 6) / (12 + round(share * 12 / (1 - share), 6)), 4)::double as share from {values(literals.IN_CORE, 'kernel, share')}")
def incore_share(spark, sf_dir):
    """Seconds in memory that the published shares imply beside 12 seconds of transfer, and the shares from them."""
    df = spark.createDataFrame(literals.IN_CORE, "kernel string, share double").select("kernel", r2(F.col("share") * 12 / (1 - F.col("share"))).alias("seconds"))
    return df.select("kernel", "seconds", F.round(m.incore_share(F.col("seconds"), 12 + F.col("seconds")), 4).alias("share"))


VOLUMES = [(8, 1.4, 0.2236), (16, 1.6, 0.1074), (32, 3.0, 0.1074), (64, 6.0, 0.1074)]


@query("scaling_efficiency", f"select nodes, round(gb / (nodes * one), 6)::double as efficiency from {values(VOLUMES, 'nodes, gb, one')}")
def scaling_efficiency(spark, sf_dir):
    df = spark.createDataFrame(VOLUMES, "nodes int, gb double, one double")
    return df.select("nodes", r2(m.scaling_efficiency(F.col("gb"), F.col("nodes"), F.col("one"))).alias("efficiency"))


@query("system_price", f"select system, sum(qty * usd)::double as usd from {values(literals.SYSTEM_PARTS, 'system, part, qty')} join (select * from {values(literals.PARTS, 'part, usd')}) using (part) group by system")
def system_price(spark, sf_dir):
    return m.system_price(literals.system_parts(spark), literals.hardware_prices(spark))


#: Prices of the systems that the price measures need; those of 16 and 32 nodes follow from the parts.
PRICED = [("nodes_8", 183_152.0), ("nodes_16", 16 * (15_495.0 + 925 + 1_200) + 7 * 2_400), ("nodes_32", 32 * (15_495.0 + 925 + 1_200) + 13 * 2_400), ("nodes_64", 1_190_080.0)]


@query(
    "price_perf",
    f"""select system_id, round(100 * price * fixed_s / 157680000, 2)::double as cents_made, cents, round(price / 1000000 / gb, 2)::double as per_gb_made, usd_per_gb
        from {values(literals.RESULTS, 'system_id, year, procs, disks, mem_gb, fixed_s, cents, gb, usd_per_gb')} join (select * from {values(PRICED, 'system_id, price')}) using (system_id)""",
)
def price_perf(spark, sf_dir):
    df = literals.published_results(spark).join(spark.createDataFrame(PRICED, "system_id string, price double"), "system_id")
    return df.select("system_id", F.round(m.cents_per_sort(F.col("price"), F.col("fixed_s")), 2).alias("cents_made"), "cents", F.round(m.dollars_per_gb(F.col("price"), F.col("gb")), 2).alias("per_gb_made"), "usd_per_gb")


@query("published_results", f"select * from {values(literals.RESULTS, 'system_id, year, procs, disks, mem_gb, fixed_s, cents, gb, usd_per_gb')}")
def published_results(spark, sf_dir):
    return literals.published_results(spark)


@query("disk_bandwidths", f"select config, read_mb, write_mb, round(read_mb / max(read_mb) over (), 6)::double as of_peak from {values(literals.BANDWIDTHS, 'config, read_mb, write_mb')}")
def disk_bandwidths(spark, sf_dir):
    df = literals.disk_bandwidths(spark)
    peak = df.agg(F.max("read_mb").alias("peak"))
    return df.crossJoin(F.broadcast(peak)).select("config", "read_mb", "write_mb", r2(F.col("read_mb") / F.col("peak")).alias("of_peak"))


@query("one_pass_projection", "select 28 as nodes, 28 * (15495.0 + 256 * 16 + 925 + 1200)::double as usd, round(28 * (15495.0 + 256 * 16 + 925 + 1200) / 1000000 / 6.2, 3)::double as per_gb, round(6.2 * 1024 / 28, 3)::double as mb_per_node")
def one_pass_projection(spark, sf_dir):
    """28 nodes with 320 MB each, all records in memory, before switches."""
    p = dict(literals.PARTS)
    usd = 28 * (p["node"] + 256 * p["memory_mb"] + p["slow_disk"] + p["network_card"])
    df = spark.createDataFrame([(28, usd, 6.2)], "nodes int, usd double, gb double")
    return df.select("nodes", "usd", F.round(m.dollars_per_gb(F.col("usd"), F.col("gb")), 3).alias("per_gb"), F.round(F.col("gb") * 1024 / F.col("nodes"), 3).alias("mb_per_node"))


@query("phase_times")
def phase_times(spark, sf_dir):
    """Seconds and bandwidth of the two phases of a two-pass sort on this machine."""
    timer, rows = m.PhaseTimer(), lineitem(spark, sf_dir)
    megabytes = rows.count() * b.RECORD_BYTES / b.MB
    with timer.phase("create"):
        listed = create_runs(addressed(rows, 4), LINEITEM, 4, 4, fresh(spark, "runs"))
    with timer.phase("merge"):
        merge_runs(listed, LINEITEM, 4).write.format("noop").mode("overwrite").save()
    return timer.table(spark, megabytes)


@query("one_minute_search")
def one_minute_search(spark, sf_dir):
    """How many records are sorted within a limit (two seconds here; a minute for the published measure)."""
    rows = lineitem(spark, sf_dir)
    n = rows.count()

    def seconds_for(k: int) -> float:
        began = time.perf_counter()
        spare = F.conv(F.substring("key", 15, 6), 16, 10).cast("bigint")  # digits that don't choose the destination
        share = rows.where(spare < F.lit((1 << 24) * k // n)) if k < n else rows
        one_pass_parallel(share, LINEITEM, 8, ranked=False).write.format("noop").mode("overwrite").save()
        return time.perf_counter() - began

    _, trials = m.largest_in_time(seconds_for, 2.0, max(1, n // 4), n)
    return spark.createDataFrame(trials, "records bigint, seconds double")


@query("startup_share")
def startup_share(spark, sf_dir):
    return spark.createDataFrame([(p, m.startup_seconds(spark, p)) for p in (1, 2, 4, 8)], "tasks int, seconds double")


@query("run_report")
def run_report(spark, sf_dir):
    """Balance, seconds, CPU, shuffled and spilled bytes and tie rate of a sort that was run to its end."""
    rows = lineitem(spark, sf_dir)
    ordered = one_pass_parallel(rows, LINEITEM, 8, ranked=False)
    seconds, stages = m.measured(spark, lambda: m.put(ordered))
    found = m.utilisation(seconds, stages, spark.sparkContext.defaultParallelism)
    ties = m.tie_rate(rows, "key").select((F.col("tied") / F.col("n_rows")).alias("tie_rate"))  # one row
    balance = exchange.balance_report(addressed(rows, 8)).crossJoin(F.broadcast(ties))
    return balance.select("*", *(F.lit(v).alias(k) for k, v in found.items()))


@query("executor_budget")
def executor_budget(spark, sf_dir):
    """Bytes that a core's sort may use in this session, before and after the safety factor, and by a probe that sorts until it spills (to 64 MB here)."""
    own = b.executor_budget(spark)
    found, trace = b.estimate_budget(b.spill_probe(spark), lo=16 * b.MB, hi=64 * b.MB, tolerance=16 * b.MB)
    return spark.createDataFrame([(own, int(b.usable(own)), found, len(trace))], "budget bigint, used bigint, probed bigint, probes int")


@query("phase_breakdown")
def phase_breakdown(spark, sf_dir):
    """Reading, communicating, sorting and writing of each one-pass variant: seconds of the steps where they are apart, of tasks where they overlap."""
    return spark.createDataFrame(workloads.phase_rows(spark, lineitem(spark, sf_dir)), "mode string, phase string, seconds double, task_s double, cpu_s double")


@query("incore_share_measured")
def incore_share_measured(spark, sf_dir):
    """The share of a sort from files to files that its kernel takes, on this machine."""
    return spark.createDataFrame(workloads.incore_rows(spark, lineitem(spark, sf_dir)), "kernel string, seconds double, total_s double, share double")


@query("cpu_by_overlap")
def cpu_by_overlap(spark, sf_dir):
    """CPU shares of the two-pass sort under each set of overlaps."""
    out = []
    for name, overlap in workloads.OVERLAPS.items():
        ordered = []

        def run(overlap=overlap, ordered=ordered):
            ordered.append(two_pass_parallel(input_slices(spark, sf_dir, "lineitem", 3), LINEITEM, 4, runs=3, overlap=frozenset(overlap)))
            m.put(ordered[0])

        seconds, stages = m.measured(spark, run)
        found = m.utilisation(seconds, stages, spark.sparkContext.defaultParallelism)
        out.append((name, found["seconds"], found["cpu_s"], found["of_tasks"], found["of_cores"]))
    return spark.createDataFrame(out, "overlap string, seconds double, cpu_s double, of_tasks double, of_cores double")


@query("memory_knee")
def memory_knee(spark, sf_dir):
    """The largest share of the table whose time is still linear, for each scan, from a measured sweep."""
    out = []
    for variant in ("buffered_rows", "rows", "columnar_stream"):
        points = [(n, s) for v, _, n, s in workloads.timed(spark, sf_dir, "interface_sweep", [variant])]
        out.append((variant, int(m.knee(points)), max(s for _, s in points)))
    return spark.createDataFrame(out, "variant string, knee_records bigint, seconds double")


@query("sweep_times")
def sweep_times(spark, sf_dir):
    """Seconds of speed-up and scale-up sorts by the number of destinations."""
    rows = [(name, *r) for name in ("speedup_sweep", "scaleup_sweep") for r in workloads.timed(spark, sf_dir, name)]
    return spark.createDataFrame(rows, "experiment string, variant string, size string, records bigint, seconds double")


@query("stripe_calibrate_writes")
def stripe_calibrate_writes(spark, sf_dir):
    """Factors of one direction, from writes to each root alone and to groups at once."""
    base = fresh(spark, "calibrate")
    rows = load(spark, sf_dir, "orders")
    found = stripes.calibrate_roots(spark, [f"{base}/root{i}" for i in range(4)], [[0, 1], [2, 3]], [rows.count()] * 4, mode="write", rows=rows)
    return spark.createDataFrame([(i, s, r, f) for i, (s, r, f) in enumerate(zip(found["solo"], found["rates"], found["factors"], strict=True))], "member int, solo double, rate double, factor int")


@query("tie_rate", "select sum(n)::bigint as n_rows, sum(case when n > 1 then n else 0 end)::bigint as tied, max(n)::bigint as largest from (select l_orderkey, l_linenumber, count(*) as n from lineitem group by all)")
def tie_rate(spark, sf_dir):
    return m.tie_rate(load(spark, sf_dir, "lineitem").select(F.struct("l_orderkey", "l_linenumber").alias("k")), "k")
