"""The ten registered queries ``opN_<name>`` and their SQL oracles: thin digests of the operators' results."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spillway.llm import bpe, decontaminate, fingerprint, langid, line_dedup, near_dup, pii, secret_scan, url_filter, warc
from spillway.llm.native_spans import told
from spillway.llm.shared import cut, fresh_path, stored

#: The URL rules that the contract states.
URL_RULES = [("allow", "org", "/"), ("block", "example.org", "/es/"), ("block", "example.org", "/en/1"), ("allow", "com", "/fr/"), ("block", "com", "/de/")]


def vocabulary_path() -> str:
    from spillway import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def held_out(doc_id: str = "doc_id"):
    return F.crc32(F.col(doc_id).cast("string")) % 4 == 2


def op1_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Personal data in every document: base spans, and all spans with those that bootstrapped patterns add."""
    found = pii.spans(table(spark, sf_dir, "documents"))
    count = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("bigint").alias(f"n_{k}")
    return found.select("doc_id", *map(count, pii.KINDS), F.sha2(told(F.col("base")), 256).alias("base_sha256"), told(F.concat("base", "added")).alias("spans"))


def op2_near_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of documents whose 3-word shingle sets have a similarity of 0.85 or more."""
    return near_dup.near_components(table(spark, sf_dir, "documents"), percent=85, size=3).drop("t")


def op3_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Host, path, rule and verdict of every page's URL."""
    judged = url_filter.judge(table(spark, sf_dir, "pages").select("page_id", "url"), URL_RULES, url_filter.train())
    return judged.select("page_id", "judged.host", "judged.path", "judged.rule", "judged.verdict", "judged.probability")


def op4_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Secrets in every document: base spans, and all spans with those of further token formats."""
    found = secret_scan.spans(table(spark, sf_dir, "documents"))
    base = F.filter("found", lambda s: s["kind"].isin(*secret_scan.KINDS))
    count = lambda k: F.size(F.filter("found", lambda s: s["kind"] == k)).cast("bigint").alias(f"n_{k}")
    return found.select("doc_id", *map(count, secret_scan.KINDS), F.sha2(told(base), 256).alias("base_sha256"), told(F.col("found")).alias("spans"))


def op5_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact fingerprints of every text and its edited text, and their likeness to each other and to the next document."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    pairs = stored(fingerprint.with_neighbour(docs), "pairs")
    clashes = stored(fingerprint.all_clashes(pairs, docs.select("text")), "clashes")
    out = pairs.join(clashes, pairs.digest == clashes.clash, "left").withColumn("fingerprint", fingerprint.named(F.col("digest"), F.col("sha"), F.col("clash"))).drop("clash")
    out = out.join(clashes, out.edited_digest == clashes.clash, "left").withColumn("edited_fingerprint", fingerprint.named(F.col("edited_digest"), F.col("edited_sha"), F.col("clash")))
    return out.select("doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", F.col("same_edited").cast("double").alias("near_edited"), F.col("same_next").cast("double").alias("near_next"))


def op6_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of each document that lie inside a benchmark window, and the items found."""
    found = decontaminate.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("bigint").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


def op7_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The language of every document, learned from those not held out."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    classify = langid.classifier(spark, langid.train(docs.where(~held_out())))
    told = docs.select("doc_id", held_out().alias("held_out"), classify(F.col("text")).alias("r"))
    return told.select("doc_id", "held_out", "r.lang_pred", "r.score", langid.accepted(F.col("r")).alias("accepted"))


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every page written to WARC archives and read back; payload figures come from what was read."""
    path = fresh_path(spark, "warc")
    warc.write_archive(table(spark, sf_dir, "pages"), path)
    records = warc.read_archive(spark, path)
    read = cut(records.select(F.col("page_id").cast("bigint").alias("page_id"), "record_type", F.col("refers_to").cast("bigint").alias("refers_to"), "declared_digest", "digest", F.octet_length("payload").cast("bigint").alias("n")))
    own, again = read.where("record_type = 'response'"), read.where("record_type = 'revisit'")
    named = again.select("refers_to", F.col("declared_digest").alias("digest")).distinct()
    held = named.join(own.select(F.col("page_id").alias("refers_to"), "digest", "n").distinct(), ["refers_to", "digest"])
    revisits = again.select("page_id", F.col("declared_digest").alias("digest"), "record_type", "refers_to")
    told = warc.dealt_join(revisits, held, ["refers_to", "digest"], F.xxhash64("page_id"), "left")
    columns = ["page_id", F.col("n").alias("payload_bytes"), F.col("digest").alias("payload_digest"), "record_type", "refers_to"]
    return own.select(columns).unionByName(told.select(columns))


def op9_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines of each document and what is left without those that other documents share."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    marked = line_dedup.with_bitmaps(docs, stored(line_dedup.keep_bitmaps(docs), "keep"), "_keep")
    n_lines = F.size(line_dedup.lines_of(F.col("text"))).cast("bigint")
    return marked.select("doc_id", n_lines.alias("n_lines"), line_dedup.n_lost(F.col("_keep")).alias("n_dropped"), F.sha2(line_dedup.kept_text(F.col("text"), F.col("_keep")), 256).alias("kept_sha256"))


def op10_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token ids of every text and the text decoded from them."""
    path = vocabulary_path()
    ids = table(spark, sf_dir, "documents").select("doc_id", bpe.encoder(path)(F.col("text")).alias("ids"))
    return ids.select("doc_id", (F.octet_length("ids") / 4).cast("bigint").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), F.sha2(bpe.decoder(path)(F.col("ids")), 256).alias("decoded_sha256"))


WORDS_SQL = r"""regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"""

ORACLE: dict[str, str] = {
    "op2_near_dup": r"""
with recursive w as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^ \t\n\x0B\f\r]+') as w from documents),
s as (select distinct doc_id, array_to_string(w[i : i + least(len(w), 3) - 1], ' ') as s from w, unnest(range(1, greatest(len(w) - 2, 1) + 1)) as t(i) where len(w) > 0),
n as (select doc_id, count(*) as n from s group by doc_id),
p as (select x.doc_id as a, y.doc_id as b, count(*) as k from s x join s y using (s) where x.doc_id <> y.doc_id group by 1, 2),
e as (select a, b from p join n x on x.doc_id = a join n y on y.doc_id = b where 100 * k >= 85 * (x.n + y.n - k)),
r as (select doc_id as a, doc_id as c from documents union select r.a, e.b from r join e on r.c = e.a),
c as (select a, min(c) as component_id from r group by a)
select doc_id, coalesce(n, 0)::bigint as n_shingles, component_id, doc_id = component_id as kept
from documents left join n using (doc_id) join c on doc_id = a""",
    "op9_line_dedup": r"""
with l as (select doc_id, i, x, translate(trim(x, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as k
           from (select doc_id, generate_subscripts(s, 1) as i, unnest(s) as x from (select doc_id, string_split(coalesce(text, ''), chr(10)) as s from documents))),
g as (select k, max(doc_id) as keeper from l where length(k) >= 20 group by k having count(distinct doc_id) >= 3),
m as (select l.doc_id, i, x, g.k is not null and l.doc_id <> keeper as lost from l left join g using (k))
select doc_id, count(*)::bigint as n_lines, count(*) filter (lost)::bigint as n_dropped,
       sha256(coalesce(string_agg(x, chr(10) order by i) filter (not lost), '')) as kept_sha256
from m group by doc_id""",
    "op6_decontaminate": rf"""
with d as (select doc_id, {WORDS_SQL} as w from documents),
b as (select item_id, {WORDS_SQL} as w from benchmark),
win as (select distinct item_id, least(len(w), 10) as k, array_to_string(w[j : j + least(len(w), 10) - 1], ' ') as s
        from b, unnest(range(1, greatest(len(w) - 9, 1) + 1)) as t(j) where len(w) > 0),
ks as (select distinct k from win),
dw as (select doc_id, k, i, array_to_string(w[i : i + k - 1], ' ') as s from d, ks, unnest(range(1, len(w) - k + 2)) as t(i)),
hit as (select doc_id, item_id, i, k from dw join win using (k, s)),
pos as (select doc_id, count(distinct p) as n_hit from hit, unnest(range(i, i + k)) as t(p) group by doc_id),
its as (select doc_id, count(*) as n_items, string_agg(s, ',' order by s) as ids from (select distinct doc_id, item_id::varchar as s from hit) group by doc_id)
select doc_id, len(w)::bigint as n_words, coalesce(n_hit, 0)::bigint as n_hit, coalesce(n_items, 0)::bigint as n_items,
       sha256(coalesce(ids, '')) as items_sha256, coalesce(n_hit, 0) > 0 as contaminated
from d left join pos using (doc_id) left join its using (doc_id)""",
}

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_pii, op2_near_dup, op3_url_filter, op4_secrets, op5_fingerprint, op6_decontaminate, op7_language, op8_warc, op9_line_dedup, op10_bpe)}
