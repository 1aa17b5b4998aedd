"""Queries of the sorting methods. A sort is shown as its rows' identity, key and global rank."""

from __future__ import annotations

import json
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spillway.functions import keys
from spillway.operators import exchange, kernels, merge, runs, splitters, validate
from spillway.operators.onepass import addressed, one_pass_local, one_pass_parallel, range_builtin, record_session, scan_plan
from spillway.operators.twopass import one_exchange, sliced, two_pass_local, two_pass_parallel
from spillway.plans.sortplan import SortPlan
from spillway.plans.stripes import StripeLayout, read_striped, write_striped
from spillway.sources.store import fresh, held
from spillway.sources.tables import INPUTS, LINEITEM, input_slices, load, sort_input

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE: dict[str, str] = {}
P = 8


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            ORACLE[name] = sql
        return f

    return add


KEY_SQL = {t: f"substring(md5(concat_ws('-', {', '.join(i.keyed)})), 1, 20)" for t, i in INPUTS.items()}
P56_SQL = "('0x' || substring(key, 1, 14))::bigint"


def keyed_sql(table: str) -> str:
    return f"(select *, {P56_SQL} as p56 from (select *, {KEY_SQL[table]} as key from {table}))"


def ranked_sql(table: str) -> str:
    what = INPUTS[table]
    return f"select {', '.join(what.shown)}, key, row_number() over (order by key, {', '.join(what.ties)})::bigint as rank from {keyed_sql(table)}"


def shown(df: DataFrame, table: str = "lineitem") -> DataFrame:
    return df.select(*INPUTS[table].shown, "key", F.col("rank").cast("bigint").alias("rank"))


LINE_RANK = ranked_sql("lineitem")


def lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sort_input(spark, sf_dir, "lineitem")


@query("key_uniform", f"select l_orderkey, l_linenumber, l_partkey, l_suppkey, key, p56, (p56 >> 53)::int as dest, ((p56 >> 49) & 15)::int as bucket, (p56 >> 17) & 4294967295 as prefix32 from {keyed_sql('lineitem')}")
def key_uniform(spark, sf_dir):
    dest, bucket, prefix = keys.two_level_address("p56", P, 4)
    return lineitem(spark, sf_dir).select(*INPUTS["lineitem"].shown, "key", "p56", dest.alias("dest"), bucket.alias("bucket"), prefix.alias("prefix32"))


@query(
    "key_normalized",
    """select 'o_orderkey' as what, o_orderkey as id, row_number() over (order by o_orderkey)::bigint as rank from orders
       union all select 'c_acctbal', c_custkey, row_number() over (order by c_acctbal, c_custkey)::bigint from customer
       union all select 'ts', event_id, row_number() over (order by ts, event_id)::bigint from events
       union all select 'p_name', p_partkey, row_number() over (order by p_name, p_partkey)::bigint from part""",
)
def key_normalized(spark, sf_dir):
    def ranked(table: str, what: str, id_: str, key) -> DataFrame:
        # typed keys as one BIGINT: dealt by sampled ranges of it and of the id, so no window spans the table
        df = load(spark, sf_dir, table).select(F.lit(what).alias("what"), F.col(id_).alias("id"), key.alias("k"), *([F.col(what).alias("v")] if what == "p_name" else []))
        by = ["k", *(["v"] if what == "p_name" else []), "id"]
        placed = splitters.range_destination(df, by, splitters.sample_splitters(df, by, 4))
        ordered = exchange.send(placed, 4).sortWithinPartitions(*by)
        return exchange.global_rank(ordered, exchange.dest_counts(placed)).select("what", "id", "rank")

    parts = [
        ranked("orders", "o_orderkey", "o_orderkey", keys.from_long("o_orderkey")),
        ranked("customer", "c_acctbal", "c_custkey", keys.from_double("c_acctbal")),
        ranked("events", "ts", "event_id", keys.from_timestamp("ts")),
        ranked("part", "p_name", "p_partkey", keys.from_string("p_name")),
    ]
    return parts[0].unionByName(parts[1]).unionByName(parts[2]).unionByName(parts[3])


@query("bucket_hist", f"select (p56 >> 50)::int as bucket, count(*)::bigint as n, round(count(*) * 1.0 / sum(count(*)) over (), 9)::double as share from {keyed_sql('lineitem')} group by 1")
def bucket_hist(spark, sf_dir):
    n = lineitem(spark, sf_dir).groupBy(keys.bit_bucket("p56", 6).alias("bucket")).agg(F.count("*").alias("n"))
    total = n.agg(F.sum("n").alias("total"))  # one row
    return n.crossJoin(F.broadcast(total)).select("bucket", "n", F.round(F.col("n") / F.col("total"), 9).alias("share"))


TABLES = ("lineitem", "orders", "events", "documents", "customer", "part")


@query(
    "bucket_cap",
    " union all ".join(f"select {cap} as most, least({cap.bit_length() - 1}, greatest(0, ceil(log2(greatest(count(*), 1) * 64.0 * 16 / 524288))))::int as bits from lineitem" for cap in (4, 16, 64)),
)
def bucket_cap(spark, sf_dir):
    """Bucket bits of 64 times the table when the number of buckets is capped by the entries of an address cache."""
    n = load(spark, sf_dir, "lineitem").count() * 64
    return spark.createDataFrame([(cap, keys.choose_bucket_bits(n, copies=2, max_buckets=cap)) for cap in (4, 16, 64)], "most int, bits int")


@query("bucket_bits", " union all ".join(f"select '{t}' as name, {c} as copies, greatest(0, ceil(log2(greatest(count(*), 1) * 8.0 * {c} / 524288)))::int as bits from {t}" for t in TABLES for c in (1, 2)))
def bucket_bits(spark, sf_dir):
    rows = [(t, c, keys.choose_bucket_bits(load(spark, sf_dir, t).count(), copies=c)) for t in TABLES for c in (1, 2)]
    return spark.createDataFrame(rows, "name string, copies int, bits int")


@query(
    "record_pack",
    f"""select l_orderkey, l_linenumber, l_partkey, l_suppkey, (10 + length(rec))::int as bytes, md5(key || hex(encode(rec))) as digest
        from (select *, substring(rpad(concat_ws('~', l_orderkey, l_partkey, l_suppkey, l_linenumber, l_returnflag, l_linestatus), 90, ' '), 1, 90) as rec from {keyed_sql('lineitem')})""",
)
def record_pack(spark, sf_dir):
    df = load(spark, sf_dir, "lineitem").withColumn("key", keys.uniform_key(*INPUTS["lineitem"].keyed))
    packed = df.withColumn("rec", keys.packed_record("key", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_returnflag", "l_linestatus"))
    digits = F.hex("rec")
    return packed.select(*INPUTS["lineitem"].shown, F.octet_length("rec").alias("bytes"), F.md5(F.concat(F.lower(F.substring(digits, 1, 20)), F.substring(digits, 21, 1000))).alias("digest"))


for _kernel in ("global", "bucket", "radix", "rowswap"):

    def _sorted(spark, sf_dir, kernel=_kernel):
        return shown(one_pass_parallel(lineitem(spark, sf_dir), LINEITEM, P, kernel=kernel))

    query(f"sort_{_kernel}", LINE_RANK)(_sorted)


@query("sort_radix_apart", LINE_RANK)
def sort_radix_apart(spark, sf_dir):
    """The radix kernel without overlap of sorting and writing: a partition's buckets are all sorted before the first is handed on."""
    rows = addressed(lineitem(spark, sf_dir), P)
    return shown(exchange.global_rank(kernels.sort_kernel(exchange.send(rows, P), "radix", LINEITEM, overlap_write=False), exchange.dest_counts(rows)))


@query("sort_ties_date", f"select {', '.join(LINEITEM)}, row_number() over (order by l_shipdate, {', '.join(LINEITEM)})::bigint as rank from lineitem")
def sort_ties_date(spark, sf_dir):
    """2,499 or fewer distinct keys: the native radix sort orders by one BIGINT, ties are told apart by all columns."""
    df = load(spark, sf_dir, "lineitem").withColumn("k", keys.from_timestamp("l_shipdate"))
    by = ["k", *LINEITEM]
    placed = splitters.range_destination(df, by, splitters.sample_splitters(df, by, P))
    ordered = exchange.send(placed, P).sortWithinPartitions(*by)
    return exchange.global_rank(ordered, exchange.dest_counts(placed)).select(*LINEITEM, "rank")


RADIX_SQL = f"(select *, (p56 >> 54)::int as bucket, (p56 >> 22) & 4294967295 as prefix32 from {keyed_sql('lineitem')})"


def radix_input(spark, sf_dir):
    df = lineitem(spark, sf_dir)
    return df.withColumns({"bucket": keys.bit_bucket("p56", 2), "prefix32": keys.key_prefix("p56", 2)})


@query("radix_digit_hist", " union all ".join(f"select {k} as pass, bucket, (prefix32 >> {10 + 11 * k}) & 2047 as digit, count(*)::bigint as n from {RADIX_SQL} group by all" for k in (0, 1)))
def radix_digit_hist(spark, sf_dir):
    parts = [kernels.digit_histogram(radix_input(spark, sf_dir), k).select(F.lit(k).alias("pass"), "bucket", "digit", "n") for k in (0, 1)]
    return parts[0].unionByName(parts[1])


@query("radix_digit_rank", f"select bucket, digit, n, (sum(n) over (partition by bucket order by digit) - n)::bigint as start from (select bucket, (prefix32 >> 21) & 2047 as digit, count(*)::bigint as n from {RADIX_SQL} group by all)")
def radix_digit_rank(spark, sf_dir):
    return kernels.digit_ranks(kernels.digit_histogram(radix_input(spark, sf_dir), 1))


@query(
    "radix_permute",
    f"""with a as (select o_orderkey, (p56 >> 54)::int as bucket, (p56 >> 22) & 4294967295 as prefix32 from {keyed_sql('orders')}),
        b as (select *, (row_number() over (partition by bucket order by (prefix32 >> 10) & 2047, o_orderkey) - 1)::bigint as first_pass from a)
        select o_orderkey, bucket, first_pass, (row_number() over (partition by bucket order by (prefix32 >> 21) & 2047, first_pass) - 1)::bigint as second_pass from b""",
)
def radix_permute(spark, sf_dir):
    df = sort_input(spark, sf_dir, "orders").withColumns({"bucket": keys.bit_bucket("p56", 2), "prefix32": keys.key_prefix("p56", 2)})
    first = kernels.permute_by_digit(df, "o_orderkey", 0, "first_pass")
    return kernels.permute_by_digit(first, "first_pass", 1, "second_pass").select("o_orderkey", "bucket", "first_pass", "second_pass")


@query("radix_ties", f"select bucket, prefix32 >> 10 as bits, count(*)::bigint as n from {RADIX_SQL} group by all having count(*) > 1")
def radix_ties(spark, sf_dir):
    return kernels.tied_rows(radix_input(spark, sf_dir))


@query("gather_records", "select doc_id, n_chars, source, row_number() over (order by md5(text), doc_id)::bigint as rank from documents")
def gather_records(spark, sf_dir):
    docs = load(spark, sf_dir, "documents")
    pointers = docs.select("doc_id", F.substring(F.md5("text"), 1, 20).alias("key"), F.md5("text").alias("whole")).withColumn("p56", keys.p56("key"))
    ranked = one_pass_parallel(pointers, ("whole", "doc_id"), 4).select("doc_id", "rank")
    return kernels.gather_records(ranked, docs.select("doc_id", "n_chars", "source"), "doc_id").select("doc_id", "n_chars", "source", "rank")


@query("one_pass_local", LINE_RANK)
def one_pass_local_query(spark, sf_dir):
    return shown(one_pass_local(lineitem(spark, sf_dir), LINEITEM))


@query("one_pass_local_steps", LINE_RANK)
def one_pass_local_steps(spark, sf_dir):
    return shown(one_pass_local(lineitem(spark, sf_dir), LINEITEM, overlap="none"))


for _io in ("buffered_rows", "rows"):  # the columnar stream is what one_pass_interleaved reads

    def _scanned(spark, sf_dir, io=_io):
        reader = record_session(spark) if io == "rows" else spark
        return shown(one_pass_parallel(scan_plan(lineitem(reader, sf_dir), io), LINEITEM, P))

    query(f"scan_{_io}", LINE_RANK)(_scanned)

for _mode in ("synchronous", "interleaved", "threaded"):

    def _passed(spark, sf_dir, mode=_mode):
        return shown(one_pass_parallel(lineitem(spark, sf_dir), LINEITEM, P, mode=mode))

    query(f"one_pass_{_mode}", LINE_RANK)(_passed)


@query("one_pass_hybrid", LINE_RANK)
def one_pass_hybrid(spark, sf_dir):
    """Input on the two fast members of four, output over all."""
    layout = four_roots(fresh(spark, "stripes"))
    return shown(one_pass_parallel(lineitem(spark, sf_dir), LINEITEM, P, mode="hybrid", layout=layout, read_members=(2, 3)))


@query("one_pass_general_p", LINE_RANK)
def one_pass_general_p(spark, sf_dir):
    return shown(one_pass_parallel(lineitem(spark, sf_dir), LINEITEM, 6))


@query("exchange_schedule", "select i::bigint as iteration, s::bigint as src, ((s + i) % 8)::bigint as dst from range(8) a(i), range(8) b(s)")
def exchange_schedule(spark, sf_dir):
    return exchange.exchange_schedule(spark, P)


ORDER_TRAFFIC = f"(select floor(o_orderkey * 8 / (select count(*) from orders))::int as src, (p56 >> 53)::int as dst, count(*)::bigint as records from {keyed_sql('orders')} group by all)"


def order_traffic(spark, sf_dir):
    df = sort_input(spark, sf_dir, "orders")
    return exchange.traffic_matrix(df, runs.slice_by_rank(F.col("o_orderkey"), df.count(), P), keys.bit_destination("p56", P))


@query("traffic_matrix", f"select src, dst, records, records * 100 as bytes from {ORDER_TRAFFIC}")
def traffic_matrix(spark, sf_dir):
    return order_traffic(spark, sf_dir)


@query("flush_counts", f"select src, dst, records, ceil(records / 40.0)::bigint as messages from {ORDER_TRAFFIC}")
def flush_counts(spark, sf_dir):
    return exchange.flush_counts(order_traffic(spark, sf_dir))


@query("expansion_factor", f"select src, sum(records)::bigint as n, round(max(records) * 8.0 / sum(records), 6)::double as factor from {ORDER_TRAFFIC} group by src")
def expansion_factor(spark, sf_dir):
    return exchange.expansion_factor(order_traffic(spark, sf_dir), P)


@query(
    "buffer_memory",
    f"""with f as (select max(x) as f, max(n)::double as n from (select sum(records) as n, round(max(records) * 8.0 / sum(records), 6)::double as x from {ORDER_TRAFFIC} group by src))
        select 'synchronous_naive' as mode, (200 * n)::bigint as bytes from f union all select 'synchronous', round(9 * f * n * 100 / 8)::bigint from f
        union all select 'interleaved', (100 * n + 8 * 4096)::bigint from f union all select 'threaded', (100 * n + 2 * 8 * 4096)::bigint from f""",
)
def buffer_memory(spark, sf_dir):
    m = exchange.expansion_factor(order_traffic(spark, sf_dir), P).agg(F.max("factor").alias("f"), F.max("n").alias("n")).first()
    return exchange.buffer_memory(spark, P, m["n"], m["f"])


@query(
    "dest_balance",
    f"""select 'lineitem' as name, (p56 >> 53)::int as dest, count(*)::bigint as n from {keyed_sql('lineitem')} group by all
        union all select 'orders_by_bits', (o_orderkey >> 53)::int, count(*)::bigint from orders group by all""",
)
def dest_balance(spark, sf_dir):
    even = exchange.dest_counts(lineitem(spark, sf_dir).withColumn("dest", keys.bit_destination("p56", P)))
    skew = exchange.dest_counts(load(spark, sf_dir, "orders").withColumn("dest", keys.bit_destination("o_orderkey", P)))
    return even.select(F.lit("lineitem").alias("name"), "dest", "n").unionByName(skew.select(F.lit("orders_by_bits").alias("name"), "dest", "n"))


def sampled(df: DataFrame, by: list[str], out: list[str]) -> DataFrame:
    return one_exchange(df, tuple(by), P).select(*out, "rank")


@query("sample_sort_orders", "select o_orderkey, row_number() over (order by o_orderkey)::bigint as rank from orders")
def sample_sort_orders(spark, sf_dir):
    return sampled(load(spark, sf_dir, "orders").select("o_orderkey"), ["o_orderkey"], ["o_orderkey"])


@query("sample_sort_users", "select event_id, user_id, row_number() over (order by user_id, event_id)::bigint as rank from events")
def sample_sort_users(spark, sf_dir):
    return sampled(load(spark, sf_dir, "events").select("event_id", "user_id"), ["user_id", "event_id"], ["event_id", "user_id"])


@query("sample_sort_docs", "select doc_id, n_chars, row_number() over (order by n_chars, doc_id)::bigint as rank from documents")
def sample_sort_docs(spark, sf_dir):
    return sampled(load(spark, sf_dir, "documents").select("doc_id", "n_chars"), ["n_chars", "doc_id"], ["doc_id", "n_chars"])


@query("sample_sort_text", "select doc_id, row_number() over (order by text, doc_id)::bigint as rank from documents")
def sample_sort_text(spark, sf_dir):
    """Splitters have a bounded head of the text; what reaches the driver doesn't grow with the texts."""
    df = load(spark, sf_dir, "documents").select("doc_id", "text")
    return text_sorted(df, splitters.sample_splitters(df.select(*splitters.text_order("text", "doc_id")), TEXT_KEY, P))


TEXT_KEY = ["head", "more", "tie"]


def text_sorted(df: DataFrame, cuts: DataFrame) -> DataFrame:
    placed = splitters.range_destination(df.select("doc_id", "text", *splitters.text_order("text", "doc_id")), TEXT_KEY, cuts)
    ordered = exchange.send(placed.drop(*TEXT_KEY), P).sortWithinPartitions("text", "doc_id")
    return exchange.global_rank(ordered, exchange.dest_counts(placed)).select("doc_id", "rank")


@query("sample_sort_bytes", "select doc_id, row_number() over (order by text, doc_id)::bigint as rank from documents")
def sample_sort_bytes(spark, sf_dir):
    """Splitters that deal out about equal bytes, from a sample drawn by bytes."""
    df = load(spark, sf_dir, "documents").select("doc_id", "text", "n_chars")
    return text_sorted(df, splitters.weighted_splitters(df.select(*splitters.text_order("text", "doc_id"), "n_chars"), TEXT_KEY, "n_chars", P))


@query(
    "splitter_exact",
    """with r as (select o_orderkey, row_number() over (order by o_orderkey) as k, count(*) over () as n from orders)
       select i::int - 1 as part, o_orderkey as splitter from r, range(1, 8) t(i) where k = ceil(i * n / 8.0)""",
)
def splitter_exact(spark, sf_dir):
    return splitters.exact_splitters(load(spark, sf_dir, "orders"), "o_orderkey", P).select(F.col("part"), "splitter")


@query("splitter_balance")
def splitter_balance(spark, sf_dir):
    """Records per destination and against the mean, after as many samples as it takes."""
    df = load(spark, sf_dir, "events").select("user_id", "event_id")
    return exchange.balance_report(splitters.balanced_destination(df, ["user_id", "event_id"], P)[0])


@query("range_builtin", LINE_RANK)
def range_builtin_query(spark, sf_dir):
    ordered = held(range_builtin(lineitem(spark, sf_dir), ["key", *LINEITEM], P))
    return shown(exchange.global_rank(ordered, exchange.dest_counts(ordered)))


@query("uneven_placement", ranked_sql("orders"))
def uneven_placement(spark, sf_dir):
    """All orders stand in one input partition; they are spread before they are addressed."""
    df = exchange.rebalance_input(sort_input(spark, sf_dir, "orders").coalesce(1), P)
    return shown(one_pass_parallel(df, INPUTS["orders"].ties, P), "orders")


@query("uneven_placement_kept", ranked_sql("orders"))
def uneven_placement_kept(spark, sf_dir):
    """The same without spreading: one task reads and sends all; what follows the exchange is as before."""
    return shown(one_pass_parallel(sort_input(spark, sf_dir, "orders").coalesce(1), INPUTS["orders"].ties, P), "orders")


ORDER_RUNS = f"(select o_orderkey, key, p56, floor(o_orderkey * 12 / (select count(*) from orders))::int as run_id from {keyed_sql('orders')})"


def order_runs(spark, sf_dir):
    df = sort_input(spark, sf_dir, "orders")
    return df.withColumn("run_id", runs.slice_by_rank(F.col("o_orderkey"), df.count(), 12))


def written_runs(spark, df, ties, p_count, n):
    return runs.create_runs(addressed(df, p_count), ties, p_count, n, fresh(spark, "runs"))


@query("run_summary", f"select run_id, count(*)::bigint as n, min(key) as min_key, max(key) as max_key from {ORDER_RUNS} group by run_id")
def run_summary(spark, sf_dir):
    """From the manifest of runs as written."""
    listed = written_runs(spark, order_runs(spark, sf_dir), ("o_orderkey",), 1, 12)
    return listed.groupBy("run_id").agg(F.sum("n").alias("n"), F.min("min_key").alias("min_key"), F.max("max_key").alias("max_key"))


@query("run_first_last", f"select o_orderkey, run_id, row_number() over (partition by run_id order by key, o_orderkey)::bigint as rank from {ORDER_RUNS}")
def run_first_last(spark, sf_dir):
    """Each record's place in its run: runs are dealt to partitions of their own and sorted there."""
    placed = order_runs(spark, sf_dir).withColumn("dest", F.col("run_id"))
    ordered = exchange.send(placed, 12).sortWithinPartitions("p56", "key", "o_orderkey")
    return ordered.select("o_orderkey", "run_id", (F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1) + 1).alias("rank"))


@query("run_dest_counts", f"select run_id, (p56 >> 53)::int as dest, count(*)::bigint as n from {ORDER_RUNS} group by all")
def run_dest_counts(spark, sf_dir):
    return written_runs(spark, order_runs(spark, sf_dir), ("o_orderkey",), P, 12).select("run_id", "dest", "n")


def merged(spark, sf_dir, n=5, **options):
    listed = written_runs(spark, sliced(lineitem(spark, sf_dir), n), LINEITEM, 4, n)
    return shown(merge.merge_runs(listed, LINEITEM, 4, **options))


@query("merge_frontier", LINE_RANK)
def merge_frontier(spark, sf_dir):
    return merged(spark, sf_dir)


@query("merge_heap", LINE_RANK)
def merge_heap(spark, sf_dir):
    return merged(spark, sf_dir, kernel="heap")


@query("merge_resort", LINE_RANK)
def merge_resort(spark, sf_dir):
    return merged(spark, sf_dir, kernel="resort")


@query("merge_double_buffer", LINE_RANK)
def merge_double_buffer(spark, sf_dir):
    return merged(spark, sf_dir, b_m=2, chunk_bytes=32 << 10)


@query("merge_cascade", LINE_RANK)
def merge_cascade(spark, sf_dir):
    """24 runs under a memory that holds six chunks: the merge is made in levels."""
    return merged(spark, sf_dir, n=24, memory=6 * 65_536 + 1, chunk_bytes=65_536)


for _r in (1, 2, 4, 5, 8, 12, 17, 24, 32):

    def _swept(spark, sf_dir, r=_r):
        return merged(spark, sf_dir, n=r)

    query(f"run_sweep_{_r}", LINE_RANK)(_swept)

for _c, _m in (("synchronous", "synchronous"), ("pipelined", "pipelined"), ("synchronous", "pipelined"), ("pipelined", "synchronous")):

    def _local(spark, sf_dir, c=_c, m=_m):
        return shown(two_pass_local(input_slices(spark, sf_dir, "lineitem", 12), LINEITEM, runs=12, create=c, merge=m))

    query(f"two_pass_local_{_c[0]}{_m[0]}", LINE_RANK)(_local)

for _name, _set in (("none", ()), ("rs", ("read_send",)), ("rw", ("read_write",)), ("all", ("read_send", "read_write"))):

    def _parallel(spark, sf_dir, s=frozenset(_set)):
        return shown(two_pass_parallel(input_slices(spark, sf_dir, "lineitem", 3), LINEITEM, 4, runs=3, overlap=s))

    query(f"two_pass_parallel_{_name}", LINE_RANK)(_parallel)

CYCLE = "[0, 0, 1, 1, 2, 2, 2, 3, 3, 3]"


def four_roots(base: str) -> StripeLayout:
    return StripeLayout(100, tuple((f"{base}/root{i}", f) for i, f in enumerate((2, 2, 3, 3))))


@query("stripe_assignment", f"select l_orderkey, l_linenumber, l_partkey, l_suppkey, rank, (rank - 1) // 100 as stripe, ({CYCLE})[(((rank - 1) // 100) % 10 + 1)::int]::int as member from ({LINE_RANK})")
def stripe_assignment(spark, sf_dir):
    layout = four_roots("")
    ranked = shown(one_pass_parallel(lineitem(spark, sf_dir), LINEITEM, P))
    return ranked.select(*INPUTS["lineitem"].shown, "rank", layout.stripe(F.col("rank")).alias("stripe"), layout.member(F.col("rank")).alias("member"))


@query("stripe_roundtrip", LINE_RANK)
def stripe_roundtrip(spark, sf_dir):
    layout = four_roots(fresh(spark, "stripes"))
    write_striped(shown(one_pass_parallel(lineitem(spark, sf_dir), LINEITEM, P)), layout)
    return read_striped(spark, layout)


@query("stripe_datasource", ranked_sql("orders"))
def stripe_datasource(spark, sf_dir):
    """The striped rows through a Python data source that opens each member's files."""
    layout = four_roots(fresh(spark, "stripes"))
    rows = shown(one_pass_parallel(sort_input(spark, sf_dir, "orders"), ("o_orderkey",), P), "orders")
    write_striped(rows, layout)
    return spark.read.format("striped").schema(rows.schema).option("roots", json.dumps(layout.roots)).load()


@query("sort_plan_uniform", LINE_RANK)
def sort_plan_uniform(spark, sf_dir):
    """A plan chosen from sizes under a budget so small that two passes are needed."""
    df = lineitem(spark, sf_dir)
    plan = SortPlan.choose(df, ["key"], list(LINEITEM), budget=200_000, p_count=4, uniform=True)
    return shown(plan.run(df))


@query("sort_plan_cascade", LINE_RANK)
def sort_plan_cascade(spark, sf_dir):
    """A budget that needs many runs and allows few in a merge."""
    df = lineitem(spark, sf_dir)
    plan = SortPlan.choose(df, ["key"], list(LINEITEM), budget=max(20_000, df.count() * 100 // 4 // 70), p_count=4, uniform=True, b_m=2, b_c=2)
    return shown(plan.run(df))


@query("sort_plan_typed_two_pass", "select event_id, row_number() over (order by event_type, ts, event_id)::bigint as rank from events")
def sort_plan_typed_two_pass(spark, sf_dir):
    """Skewed typed keys that need runs: sampled splitters, runs, a merge by the columns themselves."""
    df = load(spark, sf_dir, "events").select("event_id", "event_type", "ts")
    plan = SortPlan.choose(df, ["event_type", "ts"], ["event_id"], budget=df.count() * 100 // 4 // 6, p_count=4)
    return plan.run(df).select("event_id", "rank")


@query("sort_plan_typed_doubles", "select o_orderkey, row_number() over (order by o_totalprice, o_orderkey)::bigint as rank from orders")
def sort_plan_typed_doubles(spark, sf_dir):
    """The same for keys whose order only Spark has: runs are merged by its own sort."""
    df = load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice")
    plan = SortPlan.choose(df, ["o_totalprice"], ["o_orderkey"], budget=df.count() * 100 // 4 // 3, p_count=4)
    return plan.run(df).select("o_orderkey", "rank")


@query("sort_plan_typed", "select o_orderkey, row_number() over (order by o_orderdate, o_orderkey)::bigint as rank from orders")
def sort_plan_typed(spark, sf_dir):
    df = load(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate")
    return SortPlan.choose(df, ["o_orderdate"], ["o_orderkey"], p_count=P).run(df).select("o_orderkey", "rank")


def sorted_lines(spark, sf_dir):
    return one_pass_parallel(lineitem(spark, sf_dir), LINEITEM, P)


@query("sorted_check", "select 0::bigint as inside, 0::bigint as across")
def sorted_check(spark, sf_dir):
    return validate.order_violations(sorted_lines(spark, sf_dir), ["key", *LINEITEM])


@query("multiset_check", "select count(*)::bigint as n, true as same from lineitem")
def multiset_check(spark, sf_dir):
    columns = [*LINEITEM, "key"]
    before = validate.multiset(lineitem(spark, sf_dir), columns).withColumnRenamed("fingerprint", "f")
    after = validate.multiset(sorted_lines(spark, sf_dir), columns)
    return after.join(before, "n").select("n", (F.col("f") == F.col("fingerprint")).alias("same"))


CLUSTERS = (1, 2, 4, 8)
SCALED = " union all ".join(f"select {p} as nodes, (p56 >> {56 - (p.bit_length() - 1)})::int as dest, count(*)::bigint as n from {keyed_sql('lineitem')} where ('0x' || substring(key, 15, 3))::bigint < {p * 512} group by all" for p in CLUSTERS)


@query("scaleup_counts", SCALED)
def scaleup_counts(spark, sf_dir):
    """Records per node when the input grows with the nodes."""
    parts = []
    for p in CLUSTERS:
        df = lineitem(spark, sf_dir).where(F.conv(F.substring("key", 15, 3), 16, 10).cast("int") < p * 512)
        parts.append(exchange.dest_counts(df.withColumn("dest", keys.bit_destination("p56", p))).select(F.lit(p).alias("nodes"), "dest", "n"))
    return parts[0].unionByName(parts[1]).unionByName(parts[2]).unionByName(parts[3])


@query("speedup_counts", " union all ".join(f"select {p} as nodes, (p56 >> {56 - (p.bit_length() - 1)})::int as dest, count(*)::bigint as n from {keyed_sql('lineitem')} group by all" for p in CLUSTERS))
def speedup_counts(spark, sf_dir):
    """Records per node when a fixed input is dealt to more nodes."""
    grid = F.explode(F.array(*(F.struct(F.lit(p).alias("nodes"), keys.bit_destination("p56", p).alias("dest")) for p in CLUSTERS)))
    return lineitem(spark, sf_dir).select(grid.alias("g")).groupBy("g.nodes", "g.dest").agg(F.count("*").alias("n"))
