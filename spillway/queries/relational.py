"""Queries of the operators around sorting."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from spillway.functions import keys
from spillway.operators import exchange, joins
from spillway.operators.onepass import addressed
from spillway.operators.runs import create_runs
from spillway.queries.sorting import P, keyed_sql, sampled
from spillway.sources.store import fresh, stored
from spillway.sources.tables import INPUTS, LINEITEM, load, sort_input

QUERIES: dict = {}
ORACLE: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLE[name] = sql
        return f

    return add


def plain(name: str, sql: str, spark_sql: str, *tables: str):
    """A query whose logical plan is stated in SQL for both engines."""

    def run(spark, sf_dir):
        frames = {t: load(spark, sf_dir, t) for t in tables}
        return spark.sql(spark_sql, **frames)

    query(name, sql)(run)


# -- top-k, offsets, order ------------------------------------------------


@query("op_topk", "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 100")
def op_topk(spark, sf_dir):
    return load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(100)


@query("op_topk_group", "select p_brand, p_partkey, p_retailprice, position from (select *, row_number() over (partition by p_brand order by p_retailprice desc, p_partkey)::int as position from part) where position <= 3")
def op_topk_group(spark, sf_dir):
    return joins.group_top_k(load(spark, sf_dir, "part").select("p_brand", "p_partkey", "p_retailprice"), ["p_brand"], [F.desc("p_retailprice"), F.col("p_partkey")], 3)


@query("op_offset", "select o_orderkey, rank from (select o_orderkey, row_number() over (order by o_totalprice, o_orderkey)::bigint as rank from orders) where rank between 501 and 600")
def op_offset(spark, sf_dir):
    return sampled(load(spark, sf_dir, "orders").select("o_totalprice", "o_orderkey"), ["o_totalprice", "o_orderkey"], ["o_orderkey"]).where("rank between 501 and 600")


@query("op_kth", "select o_orderkey, o_totalprice from (select *, row_number() over (order by o_totalprice, o_orderkey) as rank, count(*) over () as n from orders) where rank = (n + 1) // 2")
def op_kth(spark, sf_dir):
    df = load(spark, sf_dir, "orders").select("o_totalprice", "o_orderkey")
    middle = (df.count() + 1) // 2
    return sampled(df, ["o_totalprice", "o_orderkey"], ["o_orderkey", "o_totalprice"]).where(F.col("rank") == middle).drop("rank")


def ranked_by(df, order, shown):
    """Global ranks for orders that mix directions and null places: one BIGINT or string per part isn't enough, so ranges are the built-in's."""
    ordered = stored(df.repartitionByRange(P, *order).sortWithinPartitions(*order).withColumn("dest", F.spark_partition_id()).withColumn("_at", F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1)), "ranked")
    before = exchange.offsets([(r["dest"], r["n"]) for r in exchange.dest_counts(ordered).collect()])
    table = spark_table(df, before)
    return ordered.join(F.broadcast(table), F.col("dest") == F.col("d")).select(*shown, (F.col("before") + F.col("_at") + 1).alias("rank"))


def spark_table(df, before):
    return df.sparkSession.createDataFrame(list(before.items()) or [(0, 0)], "d int, before bigint")


@query("op_multi_key", "select conv_id, turn, row_number() over (order by role desc, conv_id, turn desc)::bigint as rank from conversations")
def op_multi_key(spark, sf_dir):
    df = load(spark, sf_dir, "conversations").select("conv_id", "turn", "role")
    return ranked_by(df, [F.desc("role"), F.asc("conv_id"), F.desc("turn")], ["conv_id", "turn"])


@query("op_nulls", "select event_id, row_number() over (order by k nulls first, event_id)::bigint as low, row_number() over (order by k nulls last, event_id)::bigint as high from (select event_id, nullif(event_type, 'error') as k from events)")
def op_nulls(spark, sf_dir):
    df = load(spark, sf_dir, "events").select("event_id", F.nullif("event_type", F.lit("error")).alias("k"))
    low = ranked_by(df, [F.asc_nulls_first("k"), F.asc("event_id")], ["event_id"]).withColumnRenamed("rank", "low")
    high = ranked_by(df, [F.asc_nulls_last("k"), F.asc("event_id")], ["event_id"]).withColumnRenamed("rank", "high")
    return low.join(high, "event_id")


@query("op_desc", "select event_id, row_number() over (order by value desc, event_id)::bigint as rank from events")
def op_desc(spark, sf_dir):
    return ranked_by(load(spark, sf_dir, "events").select("event_id", "value"), [F.desc("value"), F.asc("event_id")], ["event_id"])


@query("op_ci_sort", "select doc_id, row_number() over (order by md5(lower(text)), doc_id)::bigint as rank from documents")
def op_ci_sort(spark, sf_dir):
    df = load(spark, sf_dir, "documents").select("doc_id", F.md5(F.lower("text")).alias("k"))
    return sampled(df, ["k", "doc_id"], ["doc_id"])


@query("op_expr_sort", "select doc_id, row_number() over (order by length(text), doc_id)::bigint as rank from documents")
def op_expr_sort(spark, sf_dir):
    df = load(spark, sf_dir, "documents").select("doc_id", F.length("text").alias("k"))
    return sampled(df, ["k", "doc_id"], ["doc_id"])


# -- joins ------------------------------------------------------------------

JOINED = "select o_orderkey, c_name from orders join customer on o_custkey = c_custkey"


@query("op_smj", JOINED)
def op_smj(spark, sf_dir):
    o, c = load(spark, sf_dir, "orders"), load(spark, sf_dir, "customer")
    return o.join(c.hint("merge"), o.o_custkey == c.c_custkey).select("o_orderkey", "c_name")


@query("op_bhj", "select n_name, r_name from nation join region on n_regionkey = r_regionkey")
def op_bhj(spark, sf_dir):
    n, r = load(spark, sf_dir, "nation"), load(spark, sf_dir, "region")
    return n.join(F.broadcast(r), n.n_regionkey == r.r_regionkey).select("n_name", "r_name")


@query("op_shj", "select p_brand, count(*)::bigint as n from lineitem join part on l_partkey = p_partkey group by p_brand")
def op_shj(spark, sf_dir):
    li, p = load(spark, sf_dir, "lineitem"), load(spark, sf_dir, "part")
    return li.join(p.hint("shuffle_hash"), li.l_partkey == p.p_partkey).groupBy("p_brand").agg(F.count("*").alias("n"))


@query("op_bnlj", "select n_name, p_size, count(*)::bigint as n from nation join part on p_size < n_nationkey group by all")
def op_bnlj(spark, sf_dir):
    """A theta join: the 25 nations go to every task, the parts are first counted by size."""
    n = load(spark, sf_dir, "nation").select("n_name", "n_nationkey")
    sizes = load(spark, sf_dir, "part").groupBy("p_size").agg(F.count("*").alias("n"))
    return sizes.join(F.broadcast(n), F.col("p_size") < F.col("n_nationkey")).select("n_name", "p_size", "n")


@query("op_bucketed_merge_join", JOINED)
def op_bucketed_merge_join(spark, sf_dir):
    """Both sides written into the same buckets, sorted there; later joins on the key move nothing."""
    tag = fresh(spark, "b")[-12:]
    o, c = f"orders_{tag}", f"customer_{tag}"
    load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").write.bucketBy(8, "o_custkey").sortBy("o_custkey").option("path", fresh(spark, "bucketed")).saveAsTable(o)
    load(spark, sf_dir, "customer").select("c_custkey", "c_name").write.bucketBy(8, "c_custkey").sortBy("c_custkey").option("path", fresh(spark, "bucketed")).saveAsTable(c)
    return spark.table(o).join(spark.table(c).hint("merge"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_name")


@query("op_range_join", "select o_orderkey, i::bigint as part from orders, range(8) t(i), (select count(*) as n from orders) where o_orderkey >= i * n // 8 and o_orderkey < (i + 1) * n // 8")
def op_range_join(spark, sf_dir):
    o = load(spark, sf_dir, "orders").select("o_orderkey")
    n = o.count()
    parts = spark.createDataFrame([(i, i * n // 8, (i + 1) * n // 8) for i in range(8)], "part bigint, low bigint, high bigint")
    return joins.range_join(o, "o_orderkey", parts, "low", "high", max(1, n // 16)).select("o_orderkey", "part")


@query("op_asof", "select p.event_id, e.event_id as before_id from (select * from events where event_type = 'purchase') p asof left join events e on p.user_id = e.user_id and p.ts > e.ts")
def op_asof(spark, sf_dir):
    e = load(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    return joins.asof_join(e.where("event_type = 'purchase'"), e, "user_id", "ts", "event_id", "before_id").select("event_id", "before_id")


@query("op_interval_join", "select a.event_id as error_id, b.event_id as click_id from events a join events b on a.user_id = b.user_id and a.event_type = 'error' and b.event_type = 'click' and abs(epoch(a.ts)::bigint - epoch(b.ts)::bigint) <= 3600")
def op_interval_join(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    a, b = e.where("event_type = 'error'").select("user_id", F.col("event_id").alias("error_id"), F.col("ts").alias("a_ts")), e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), F.col("ts").alias("b_ts"))
    seconds = lambda c: F.round(F.unix_micros(F.col(c).cast("timestamp")) / 1e6).cast("bigint")
    return joins.interval_join(a, b, "user_id", seconds("a_ts"), seconds("b_ts"), 3600).select("error_id", "click_id")


for _name, _sql in {
    "op_left": "select d.doc_id, l.quality from {documents} d left join {labels} l on d.doc_id = l.doc_id",
    "op_full_outer": "select c.c_custkey, s.s_suppkey from {customer} c full join {supplier} s on c.c_custkey = s.s_suppkey",
    "op_semi": "select doc_id from {documents} where doc_id in (select doc_id from {labels})",
    "op_anti": "select doc_id from {documents} where doc_id not in (select doc_id from {labels} where doc_id is not null)",
    "op_cross": "select a.r_name as a, b.r_name as b from {region} a cross join {region} b",
    "op_self": "select a.n_name as a, b.n_name as b from {nation} a join {nation} b on a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey",
    "op_hash_agg": "select l_returnflag, l_linestatus, cast(sum(cast(l_quantity as bigint)) as bigint) as q, count(*) as n from {lineitem} group by l_returnflag, l_linestatus",
    "op_distinct": "select distinct md5(text) as k from {documents}",
    "op_count_distinct": "select count(distinct text) as n_texts, count(distinct lang) as n_langs from {documents}",
    "op_gsets": "select l_returnflag, l_linestatus, count(*) as n from {lineitem} group by grouping sets ((l_returnflag, l_linestatus), (l_returnflag), ())",
    "op_cube": "select l_returnflag, l_linestatus, count(*) as n from {lineitem} group by cube (l_returnflag, l_linestatus)",
    "op_rollup": "select l_returnflag, l_linestatus, count(*) as n from {lineitem} group by rollup (l_returnflag, l_linestatus)",
    "op_union_all": "select c_nationkey as k from {customer} union all select s_nationkey from {supplier}",
    "op_union": "select c_nationkey as k from {customer} union select s_nationkey from {supplier}",
    "op_intersect": "select c_nationkey as k from {customer} intersect select s_nationkey from {supplier}",
    "op_except": "select n_nationkey as k from {nation} except select s_nationkey from {supplier}",
    "op_intersect_all": "select c_nationkey as k from {customer} intersect all select s_nationkey from {supplier}",
    "op_except_all": "select c_nationkey as k from {customer} except all select s_nationkey from {supplier}",
    "op_window_rank": "select event_id, rank() over (partition by user_id order by event_type) as r, dense_rank() over (partition by user_id order by event_type) as d, ntile(4) over (partition by user_id order by event_id) as q, percent_rank() over (partition by user_id order by event_type) as p, cume_dist() over (partition by user_id order by event_type) as c from {events}",
    "op_window_analytic": "select event_id, lag(event_id) over w as a, lead(event_id, 2) over w as b, first_value(event_id) over w as c, nth_value(event_id, 2) over w as d from {events} window w as (partition by user_id order by event_id)",
    "op_window_rows": "select event_id, min(value) over w as low, max(value) over w as high, count(*) over w as n from {events} window w as (partition by user_id order by event_id rows between 2 preceding and current row)",
    "op_case_null": "select event_id, case when event_type in ('click', 'view') then 'seen' when event_type = 'error' then null else event_type end as kind, coalesce(nullif(event_type, 'error'), 'none') as k from {events}",
    "op_bits": "select event_id, event_id & 255 as a, event_id | 1 as b, event_id >> 3 as d, bit_count(event_id) as e from {events}",
    "op_decimal": "select o_orderkey, cast(cast(o_totalprice as decimal(18,2)) * 100 as bigint) as cents from {orders}",
    "op_filter": "select l_orderkey, l_linenumber, l_partkey from {lineitem} where l_shipdate between timestamp '1996-01-01' and timestamp '1996-06-30' and l_returnflag in ('A', 'R') and l_quantity < 24 and l_linestatus like 'O%'",
}.items():
    import re as _re

    _tables = sorted(set(_re.findall(r"\{(\w+)\}", _sql)))
    plain(_name, _re.sub(r"\{(\w+)\}", r"\1", _sql), _sql, *_tables)
ORACLE["op_window_rank"] = ORACLE["op_window_rank"].replace("rank() over (partition by user_id order by event_type) as r", "rank() over (partition by user_id order by event_type)::int as r").replace("as d,", "::int as d,").replace("as q,", "::int as q,").replace(")::int as r", ")::int as r")
ORACLE["op_bits"] = ORACLE["op_bits"].replace("bit_count(event_id)", "bit_count(event_id)::int")


@query("op_sort_agg", "select l_returnflag, l_linestatus, sum(l_quantity::bigint)::bigint as q, count(*)::bigint as n from lineitem group by all")
def op_sort_agg(spark, sf_dir):
    """Groups summed from sorted runs: the group key's destination holds it whole, so nothing moves after the sort."""
    df = load(spark, sf_dir, "lineitem").select("l_returnflag", "l_linestatus", F.col("l_quantity").cast("bigint").alias("l_quantity"))
    return df.repartitionByRange(P, "l_returnflag", "l_linestatus").sortWithinPartitions("l_returnflag", "l_linestatus").groupBy("l_returnflag", "l_linestatus").agg(F.sum("l_quantity").alias("q"), F.count("*").alias("n"))


@query("op_dedup_keep_first", "select min(doc_id) as doc_id, md5(text) as k from documents group by text")
def op_dedup_keep_first(spark, sf_dir):
    docs = load(spark, sf_dir, "documents").select("doc_id", F.md5("text").alias("k"))
    return joins.dedup_keep_first(docs, ["k"], "doc_id").select("doc_id", "k")


@query("op_approx_distinct")
def op_approx_distinct(spark, sf_dir):
    return load(spark, sf_dir, "events").agg(F.approx_count_distinct("user_id", 0.02).alias("users"), F.count_distinct("user_id").alias("exact"))


@query("op_approx_quantile")
def op_approx_quantile(spark, sf_dir):
    return load(spark, sf_dir, "orders").agg(F.percentile_approx("o_totalprice", [0.25, 0.5, 0.75], 10_000).alias("q"))


@query("op_kll_quantile")
def op_kll_quantile(spark, sf_dir):
    """Quantiles from a mergeable sketch of bounded size."""
    sketch = load(spark, sf_dir, "orders").agg(F.call_function("kll_sketch_agg_bigint", F.col("o_orderkey")).alias("s"))
    return sketch.select(F.call_function("kll_sketch_get_quantile_bigint", F.col("s"), F.array(*(F.lit(i / 8) for i in range(1, 8))).cast("array<double>")).alias("q"))


@query("op_pivot", "select l_returnflag, count(*) filter (l_linestatus = 'F')::bigint as \"F\", count(*) filter (l_linestatus = 'O')::bigint as \"O\" from lineitem group by 1")
def op_pivot(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).na.fill(0)


@query("op_percentile", "select event_type, quantile_disc(event_id, 0.5) as med from events group by 1")
def op_percentile(spark, sf_dir):
    return load(spark, sf_dir, "events").groupBy("event_type").agg(F.expr("percentile_disc(0.5) within group (order by event_id)").cast("bigint").alias("med"))


@query("op_min_by", "select user_id, arg_min(event_id, (value, event_id)) as low, arg_max(event_id, (value, event_id)) as high from events group by 1")
def op_min_by(spark, sf_dir):
    by = F.struct("value", "event_id")
    return load(spark, sf_dir, "events").groupBy("user_id").agg(F.min_by("event_id", by).alias("low"), F.max_by("event_id", by).alias("high"))


@query("op_collect_sorted", "select user_id, md5(string_agg(event_id::varchar, ',' order by event_id)) as ids from events group by 1")
def op_collect_sorted(spark, sf_dir):
    return load(spark, sf_dir, "events").groupBy("user_id").agg(F.md5(F.array_join(F.array_sort(F.collect_list("event_id")), ",")).alias("ids"))


@query("op_window_range", "select event_id, count(*) over (partition by user_id order by epoch(ts)::bigint range between 86400 preceding and current row)::bigint as n from events")
def op_window_range(spark, sf_dir):
    e = load(spark, sf_dir, "events").select("event_id", "user_id", F.round(F.unix_micros(F.col("ts").cast("timestamp")) / 1e6).cast("bigint").alias("s"))
    return e.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("s").rangeBetween(-86_400, 0)).alias("n"))


@query(
    "op_session_gap",
    """with a as (select user_id, event_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) > interval 12 hours then 1 else 0 end as new from events),
        b as (select *, sum(new) over (partition by user_id order by ts) as s from a)
        select user_id, s::bigint as session, count(*)::bigint as n from b group by all""",
)
def op_session_gap(spark, sf_dir):
    e = load(spark, sf_dir, "events").select("user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    w = Window.partitionBy("user_id").orderBy("t")
    new = F.coalesce((F.col("t") - F.lag("t").over(w) > 12 * 3600 * 1_000_000).cast("bigint"), F.lit(0))
    return e.withColumn("new", new).withColumn("session", F.sum("new").over(w)).groupBy("user_id", "session").agg(F.count("*").alias("n"))


@query("op_merge_union", "select o_orderkey, row_number() over (order by o_orderkey)::bigint as rank from orders")
def op_merge_union(spark, sf_dir):
    o = load(spark, sf_dir, "orders").select("o_orderkey")
    both = o.where("o_orderkey % 2 = 0").unionByName(o.where("o_orderkey % 2 = 1"))
    return sampled(both, ["o_orderkey"], ["o_orderkey"])


# -- functions ----------------------------------------------------------------


@query("op_string", "select doc_id, md5(text) as a, lower(substring(text, 1, 5)) as b, lpad(doc_id::varchar, 8, '0') as c, length(text)::int as d, regexp_replace(substring(text, 1, 40), '[aeiou]', '*', 'g') as e, instr(text, 'e')::int as f from documents")
def op_string(spark, sf_dir):
    d = load(spark, sf_dir, "documents")
    return d.select("doc_id", F.md5("text").alias("a"), F.lower(F.substring("text", 1, 5)).alias("b"), F.lpad(F.col("doc_id").cast("string"), 8, "0").alias("c"), F.length("text").alias("d"), F.regexp_replace(F.substring("text", 1, 40), "[aeiou]", "*").alias("e"), F.instr("text", "e").alias("f"))


@query("op_url_key", "select page_id, host, row_number() over (order by host, page_id)::bigint as rank from (select page_id, regexp_extract(url, '^[a-z]+://([^/?#]*)', 1) as host from pages)")
def op_url_key(spark, sf_dir):
    df = load(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", r"^[a-z]+://([^/?#]*)", 1).alias("host"))
    return sampled(df, ["host", "page_id"], ["page_id", "host"])


@query("op_date", "select event_id, date_trunc('day', ts) as day, epoch_us(ts) as us, year(ts)::int as y, month(ts)::int as m, datediff('day', timestamp '2020-01-01', ts)::int as days from events")
def op_date(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    return e.select("event_id", F.date_trunc("day", "ts").cast("timestamp_ntz").alias("day"), F.unix_micros(F.col("ts").cast("timestamp")).alias("us"), F.year("ts").alias("y"), F.month("ts").alias("m"), F.datediff("ts", F.lit("2020-01-01")).alias("days"))


@query("op_interval", "select l_orderkey, l_linenumber, l_partkey, l_suppkey, l_shipdate + interval 30 days as due from lineitem")
def op_interval(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem")
    return li.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", (F.col("l_shipdate") + F.expr("interval 30 days")).alias("due"))


@query("op_math", "select o_orderkey, floor(o_totalprice / 1000)::bigint as a, ceil(o_totalprice / 1000)::bigint as b, (o_orderkey % 7)::bigint as c, greatest(o_orderkey, o_custkey) as d, least(o_orderkey, o_custkey) as e, case when o_totalprice < 0 then 0 when o_totalprice >= 500000 then 11 else floor(o_totalprice / 50000)::bigint + 1 end as f from orders")
def op_math(spark, sf_dir):
    o = load(spark, sf_dir, "orders")
    p = F.col("o_totalprice")
    return o.select("o_orderkey", F.floor(p / 1000).alias("a"), F.ceil(p / 1000).alias("b"), F.pmod("o_orderkey", F.lit(7).cast("bigint")).alias("c"), F.greatest("o_orderkey", "o_custkey").alias("d"), F.least("o_orderkey", "o_custkey").alias("e"), F.width_bucket(p, F.lit(0.0), F.lit(500_000.0), F.lit(10)).alias("f"))


@query("op_array", "select vec_id, list_sort(embedding)[1] as low, list_reverse_sort(embedding)[1:3] as top, len(embedding)::int as n from embeddings")
def op_array(spark, sf_dir):
    v = load(spark, sf_dir, "embeddings")
    return v.select("vec_id", F.array_sort("embedding")[0].alias("low"), F.slice(F.sort_array("embedding", asc=False), 1, 3).alias("top"), F.size("embedding").alias("n"))


@query("op_explode", "select vec_id, (i - 1)::int as dim, embedding[i] as x from embeddings, range(1, 65) t(i)")
def op_explode(spark, sf_dir):
    return load(spark, sf_dir, "embeddings").select("vec_id", F.posexplode("embedding").alias("dim", "x"))


@query("op_map", "select event_id, case event_type when 'click' then 1 when 'view' then 2 when 'purchase' then 3 end::int as code from events")
def op_map(spark, sf_dir):
    codes = F.create_map(*(F.lit(x) for pair in (("click", 1), ("view", 2), ("purchase", 3)) for x in pair))
    return load(spark, sf_dir, "events").select("event_id", F.try_element_at(codes, F.col("event_type")).alias("code"))


@query("op_struct", "select p_partkey, row_number() over (order by p_size, p_retailprice, p_partkey)::bigint as rank from part")
def op_struct(spark, sf_dir):
    df = load(spark, sf_dir, "part").select("p_partkey", F.struct("p_size", "p_retailprice", "p_partkey").alias("k"))
    return sampled(df, ["k"], ["p_partkey"])


@query("op_json", "select event_id, k, row_number() over (order by k, event_id)::bigint as rank from (select event_id, json_extract_string(props, '$.k')::bigint as k from events)")
def op_json(spark, sf_dir):
    df = load(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k"))
    return ranked_by(df, [F.asc_nulls_last("k"), F.asc("event_id")], ["event_id", "k"])


@query("op_udf", "select c_custkey, row_number() over (order by c_acctbal, c_custkey)::bigint as rank from customer")
def op_udf(spark, sf_dir):
    df = load(spark, sf_dir, "customer").select("c_custkey", keys.from_double("c_acctbal").alias("k"))
    return sampled(df, ["k", "c_custkey"], ["c_custkey"])


@query("op_pandas_agg", "select l_returnflag, sum(l_linenumber * l_linenumber)::bigint as squares from lineitem group by 1")
def op_pandas_agg(spark, sf_dir):
    import pandas as pd

    def squared(v):
        return int((v.astype("int64") ** 2).sum())

    squared.__annotations__ = {"v": pd.Series, "return": int}
    squares = F.pandas_udf(squared, T.LongType())

    # per salt first, so that no task sees a whole group
    salted = load(spark, sf_dir, "lineitem").groupBy("l_returnflag", F.pmod("l_orderkey", F.lit(16)).alias("salt")).agg(squares("l_linenumber").alias("s"))
    return salted.groupBy("l_returnflag").agg(F.sum("s").alias("squares"))


@query("op_udtf", "select i::bigint as iteration, s::bigint as src, ((s + i) % 4)::bigint as dst from range(4) a(i), range(4) b(s)")
def op_udtf(spark, sf_dir):
    @F.udtf(returnType="iteration bigint, src bigint, dst bigint")
    class Rotation:
        def eval(self, n: int):
            for i in range(n):
                for s in range(n):
                    yield i, s, (s + i) % n

    return Rotation(F.lit(4))


@query("op_key_range", f"select l_orderkey, l_linenumber, l_partkey, l_suppkey, key from {keyed_sql('lineitem')} where key >= '40' and key < '48'")
def op_key_range(spark, sf_dir):
    """A key range read from sorted runs: only files whose least and greatest keys meet it are opened."""
    df = sort_input(spark, sf_dir, "lineitem")
    listed = create_runs(addressed(df, P), LINEITEM, P, 1, fresh(spark, "runs"))
    paths = [r["path"] for r in listed.where("max_key >= '40' and min_key < '48'").select("path").collect()]
    rows = spark.read.parquet(*paths) if paths else df
    return rows.where("key >= '40' and key < '48'").select(*INPUTS["lineitem"].shown, "key")


@query("op_tablesample")
def op_tablesample(spark, sf_dir):
    return spark.sql("select o_orderkey from {orders} tablesample (10 percent) repeatable (7)", orders=load(spark, sf_dir, "orders"))


@query("op_formats", " union all ".join(f"select '{f}' as format, n_nationkey, n_name, n_regionkey from nation" for f in ("csv", "json", "orc", "parquet")))
def op_formats(spark, sf_dir):
    nation, out = load(spark, sf_dir, "nation"), None
    for kind in ("csv", "json", "orc", "parquet"):
        path = fresh(spark, kind)
        nation.write.format(kind).save(path)
        part = spark.read.format(kind).schema(nation.schema).load(path).select(F.lit(kind).alias("format"), *nation.columns)
        out = part if out is None else out.unionByName(part)
    return out


@query("op_cluster_by", f"select o_orderkey, row_number() over (order by key, o_orderkey)::bigint as rank from {keyed_sql('orders')}")
def op_cluster_by(spark, sf_dir):
    """The SQL surface: one BIGINT decides the partition, SORT BY the order in it."""
    df = addressed(sort_input(spark, sf_dir, "orders"), P)
    ordered = spark.sql("select * from {rows} distribute by dest sort by dest, p56, key, o_orderkey", rows=df)
    ordered = ordered.withColumn("_part", F.spark_partition_id()).withColumn("_at", F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1))
    held = stored(ordered, "clustered")
    first = held.groupBy("dest").agg(F.min("_at").alias("first"), F.count("*").alias("n"))
    before = exchange.offsets([(r["dest"], r["n"]) for r in first.collect()])
    return held.join(F.broadcast(first), "dest").join(F.broadcast(spark_table(df, before)), F.col("dest") == F.col("d")).select("o_orderkey", (F.col("before") + F.col("_at") - F.col("first") + 1).alias("rank"))


@query("op_star_join", "select r_name, o_orderpriority, count(*)::bigint as n from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by all")
def op_star_join(spark, sf_dir):
    t = {n: load(spark, sf_dir, n) for n in ("lineitem", "orders", "customer", "nation", "region")}
    return spark.sql("select r_name, o_orderpriority, count(*) as n from {lineitem} join {orders} on l_orderkey = o_orderkey join {customer} on o_custkey = c_custkey join {nation} on c_nationkey = n_nationkey join {region} on n_regionkey = r_regionkey group by r_name, o_orderpriority", **t)
