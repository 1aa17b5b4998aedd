"""Lines that many documents share, dropped from all but one of them.

Line hashes are range-partitioned and sorted by hash, then by document from
the largest down and by position, so each group's first row names the document
that keeps the line and where it first stands there. Before that shuffle the
rows of a hash are summed up in a fixed number of salted parts, so a line that
a third of the documents hold is no larger a group than any other; where lines
meet the shared hashes, the rows of such a line are dealt into parts. The result is a sparse bitmap of kept lines for each
document that loses some; texts are touched only when it is applied.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spillway.llm.native_spans import let
from spillway.llm.shared import HOT_ROWS, dealt_join, free_names, stored

LEAST_CHARS, LEAST_DOCS = 20, 3
SALTS = 32
BLANKS = " \t\n\x0b\x0c\r"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
BITMAP = "array<struct<word:int,bits:bigint>>"


def lines_of(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def line_key(line: Column) -> Column:
    """The line without blanks at both ends, A-Z lower-cased (others stay as they are)."""
    return let(F.trim(line, F.lit(BLANKS)), lambda bare: F.when(F.octet_length(bare) == F.length(bare), F.lower(bare)).otherwise(F.translate(bare, UPPER, LOWER)))


def occurrences(docs: DataFrame, *, doc_id: str, text: str, least_chars: int) -> DataFrame:
    """(doc_id, t, a, b, line): a 128-bit hash of each long enough key, its line number, and the text's hash."""
    keys = F.transform(lines_of(F.col(text)), lambda x, i: F.struct(line_key(x).alias("k"), i.alias("line")))
    long = F.filter(keys, lambda k: F.length(k["k"]) >= least_chars)
    hashed = F.transform(long, lambda k: F.struct(F.xxhash64(k["k"]).alias("a"), F.xxhash64(F.lit("~"), k["k"]).alias("b"), k["line"].alias("line")))
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.xxhash64(F.col(text)).alias("t"), hashed.alias("h"))
    return rows.select("doc_id", "t", F.explode("h").alias("h")).select("doc_id", "t", "h.a", "h.b", "h.line")


def shared_keys(rows: DataFrame, *, least_docs: int) -> DataFrame:
    """(a, b, keeper, first_line, docs): the hashes that at least ``least_docs`` documents hold, the largest id among them, where the line first stands there, and how many hold it."""
    salt = F.pmod(F.coalesce(F.xxhash64("doc_id"), F.lit(0)), F.lit(SALTS))
    once = rows.groupBy("a", "b", "doc_id", "t").agg(F.min("line").alias("line"))
    parts = once.groupBy("a", "b", salt.alias("salt")).agg(F.count("*").alias("n"), F.max(F.struct("doc_id", (-F.col("line")).alias("back"))).alias("last"))
    parts = parts.select("a", "b", "n", F.col("last.doc_id").alias("top"), (-F.col("last.back")).alias("line"))
    order = [F.desc_nulls_last("top"), F.asc("line")]
    dealt = parts.repartitionByRange("a").sortWithinPartitions("a", "b", *order)
    first = dealt.withColumn("docs", F.sum("n").over(Window.partitionBy("a", "b"))).withColumn("at", F.row_number().over(Window.partitionBy("a", "b").orderBy(*order)))
    return first.where((F.col("at") == 1) & (F.col("docs") >= least_docs)).select("a", "b", F.col("top").alias("keeper"), F.col("line").alias("first_line"), "docs")


def keep_bitmaps(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", least_chars: int = LEAST_CHARS, least_docs: int = LEAST_DOCS) -> DataFrame:
    """(doc_id, t, keep) for each document that loses lines.

    ``keep`` has the words of 64 lines in which a line is lost, bit set where
    it stays; words that keep all lines are left out. ``t`` is the text's hash:
    rows that repeat an id are told apart by it, equal rows share a bitmap.
    Each row counts as a document; all rows with the largest id keep a line; a
    null id is less than any other. Null text is one empty line.
    """
    rows = stored(occurrences(docs, doc_id=doc_id, text=text, least_chars=least_chars), "occurrences")
    shared = stored(shared_keys(rows, least_docs=least_docs), "lines")
    hot = shared.where(F.col("docs") >= HOT_ROWS)
    lost = dealt_join(rows, shared.drop("first_line", "docs"), ["a", "b"], F.xxhash64("doc_id", "line"), hot).where(~F.col("doc_id").eqNullSafe(F.col("keeper")))
    words = lost.groupBy("doc_id", "t", F.floor(F.col("line") / 64).cast("int").alias("word")).agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("bigint"), (F.col("line") % 64).cast("int"))).alias("lost"))
    return words.groupBy("doc_id", "t").agg(F.array_sort(F.collect_list(F.struct("word", F.bitwise_not("lost").alias("bits")))).alias("keep"))


def kept_text(text: Column, keep: Column) -> Column:
    """``text`` without the lines that its bitmap drops (null: none)."""

    def by_words(words: Column, lines: Column) -> Column:
        bit = lambda i: F.call_function("shiftrightunsigned", F.get(words, F.floor(i / 64).cast("int")), (i % 64).cast("int")).bitwiseAND(1) == 1
        return F.array_join(F.filter(lines, lambda _, i: bit(i)), "\n")

    def dense(lines: Column) -> Column:
        words = let(F.map_from_entries(keep), lambda m: F.transform(F.sequence(F.lit(0), F.floor((F.size(lines) - 1) / 64).cast("int")), lambda w: F.coalesce(F.try_element_at(m, w), F.lit(-1).cast("bigint"))))
        return let(words, lambda ws: by_words(ws, lines))

    return F.when(keep.isNull(), F.coalesce(text, F.lit(""))).otherwise(let(lines_of(text), dense))


def n_lost(keep: Column) -> Column:
    """How many lines a bitmap drops."""
    return F.coalesce(F.aggregate(keep, F.lit(0).cast("bigint"), lambda n, w: n + F.bit_count(F.bitwise_not(w["bits"]))), F.lit(0).cast("bigint"))


def with_bitmaps(docs: DataFrame, bitmaps: DataFrame, keep: str, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` with a new column ``keep``: its bitmap, or null if it loses nothing. All names of other columns are allowed."""
    one, two = free_names(docs.withColumn(keep, F.lit(0)), "id", "t")
    small = bitmaps.select(F.col("doc_id").alias(one), F.col("t").alias(two), F.col("keep").alias(keep))
    return docs.join(small, F.col(doc_id).eqNullSafe(F.col(one)) & (F.xxhash64(F.col(text)) == F.col(two)), "left").drop(one, two)


def drop_shared_lines(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", **limits) -> DataFrame:
    """``docs`` with shared lines taken out of ``text``; a null text stays null; other columns and all rows stay."""
    (keep,) = free_names(docs, "keep")
    marked = with_bitmaps(docs, stored(keep_bitmaps(docs, doc_id=doc_id, text=text, **limits), "keep"), keep, doc_id=doc_id, text=text)
    new = F.when(F.col(keep).isNull(), F.col(text)).otherwise(kept_text(F.col(text), F.col(keep)))
    return marked.withColumn(text, new).select(*docs.columns)
