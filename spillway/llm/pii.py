"""Personal data: base patterns, and identifiers found through the contexts of known ones.

Bootstrapping: base spans are the seeds. A lexical pattern is the two words to
the left of an identifier plus its loose shape; an identifier is a base span or an
identifier-like token, whose groups of digits signs and blanks may join. Patterns and
token values form a graph; a pattern's confidence is the share of its
instances' scores, an instance's score grows with its patterns' confidences,
and the two are computed in turns. A pattern is trusted if several different
seeds support it, its confidence is high and its words mostly announce
identifiers in the corpus at large. Tokens under trusted patterns join the spans
and support further patterns, in rounds until no pattern is added.

All of this is DataFrame work; texts are never shuffled. Patterns stay in
stored tables of any size; none reach the driver.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spillway.llm.native_spans import FOUND, SPAN, found_in, let
from spillway.llm.shared import passes, sieve, stored

KINDS = ("email", "ip", "card", "phone")

#: The kinds' patterns with possessive repeats. The first alternative of a look-behind start keeps
#: long runs linear; \G lets a match begin right where the last one ended.
EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"[0-9](?:[\x20-]?+[0-9])++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"

#: Bootstrapping: turns, different seeds that a pattern needs, least confidence, least share of its words' uses.
TURNS, LEAST_SEEDS, LEAST_CONFIDENCE, LEAST_SHARE = 3, 4, 0.8, 0.5
#: Parts into which the candidates of one pattern are dealt when patterns are joined to them.
SALTS = 16
#: An identifier-like token from its first digit or @ on: groups of digits that signs and blanks join (a dotted quad stands
#: alone), else the rest of the word. And how far its head and context reach (characters).
QUAD = r"[0-9]++\.[0-9]++\.[0-9]++\.[0-9]"
GROUPS = rf"(?!{QUAD})[0-9]++(?:[()./-]++[0-9]++)*+(?![\p{{L}}\p{{N}}@_])"
TOKEN = rf"{GROUPS}(?:[()./-]*+\x20[\x20()./-]*+{GROUPS})++|[0-9@]\S*+"
CONTEXT = 64
#: Code points in a piece of text that contexts are cut from.
PIECE = 1024


def digits(v: Column) -> Column:
    return F.regexp_replace(v, "[^0-9]", "")


def luhn(number: Column) -> Column:
    """Whether a string of digits passes the Luhn check."""
    n = F.length(number)

    def worth(i: Column) -> Column:
        d = F.substring(number, i, F.lit(1)).cast("int") * F.when((n - i) % 2 == 1, 2).otherwise(1)
        return F.when(d > 9, d - 9).otherwise(d)

    return F.aggregate(F.transform(F.sequence(F.lit(1), n), worth), F.lit(0), lambda s, d: s + d) % 10 == 0


def small_parts(v: Column) -> Column:
    def small(part: Column) -> Column:
        bare = F.ltrim(part, F.lit("0"))
        return (F.length(bare) < 3) | ((F.length(bare) == 3) & (bare <= "255"))

    return F.forall(F.split(v, r"\."), small)


def valid_card(v: Column) -> Column:
    d = digits(v)
    return F.when(F.length(v) > 2 * 19, False).when(F.length(d).between(14, 19), luhn(d)).otherwise(False)


def base_found(text: Column) -> Column:
    """All base spans of a text with their values, unsorted."""
    none = F.array().cast(FOUND)
    email = F.when(F.contains(text, F.lit("@")), found_in(text, EMAIL)).otherwise(none)
    ip = F.filter(found_in(text, IP), lambda s: small_parts(s["value"]))
    card = F.filter(found_in(text, CARD), lambda s: valid_card(s["value"]))
    phone = F.when(F.contains(text, F.lit("+")), F.filter(found_in(text, PHONE), lambda s: F.length(digits(s["value"])).between(10, 15))).otherwise(none)

    def named(found: Column, kind: str, order: int) -> Column:
        return F.transform(found, lambda s: F.struct(s["start"].alias("start"), F.lit(order).alias("order"), s["end"].alias("end"), F.lit(kind).alias("kind"), s["value"].alias("value")))

    return F.concat(*(named(s, k, i) for i, (k, s) in enumerate(zip(KINDS, (email, ip, card, phone), strict=True))))


def bare_spans(found: Column) -> Column:
    return F.transform(found, lambda s: F.struct(s["start"].alias("start"), s["order"].alias("order"), s["end"].alias("end"), s["kind"].alias("kind")))


def base_spans(text: Column) -> Column:
    """All base spans of a text, unsorted."""
    return bare_spans(base_found(text))


def shape(token: Column) -> Column:
    """A loose class, so that a context can bring in forms that no seed has: with @, digits and signs alone, or others."""
    return F.when(F.contains(token, F.lit("@")), "@").when(token.rlike(r"\p{L}"), "a9").otherwise("9")


def words_of(text: Column) -> Column:
    """Lower-cased words after two empty ones, which stand for the text's start."""
    return F.concat(F.array(F.lit(""), F.lit("")), F.filter(F.split(F.lower(text), r"\s+"), lambda w: w != ""))


def left_words(pieces: Column, start: Column) -> Column:
    """The last two words before the one in which ``start`` lies, whatever they are; null if the context is too short to hold them."""
    at = F.floor(start / PIECE).cast("int")
    left = F.right(F.concat(F.coalesce(F.get(pieces, at - 1), F.lit("")), F.coalesce(F.substring(F.get(pieces, at), F.lit(1), start % PIECE), F.lit(""))), F.lit(CONTEXT))
    words = words_of(F.regexp_extract(left, r"(?s)^(.*\s)?", 0))
    return F.when((F.size(words) >= 4) | (start <= CONTEXT), F.array_join(F.slice(words, -2, 2), " "))


def candidates(text: Column, base: Column) -> Column:
    """Base spans and the identifier-like tokens outside them: ``array<struct<start, end, value, words, shape, kind>>``; a token's kind is null."""

    def core(t: Column) -> Column:
        head = F.regexp_extract(t["before"], r"(\S*)$", 1)
        whole = F.concat(head, t["value"])
        lead = F.length(F.regexp_extract(whole, r"^([^A-Za-z0-9+]*)", 1))
        value = F.regexp_replace(F.substring(whole, lead + 1, F.length(whole)), r"[^A-Za-z0-9]++$", "")
        start = t["start"] - F.length(head) + lead
        return F.struct(start.alias("start"), (start + F.length(value)).alias("end"), value.alias("value"), F.lit(None).cast("string").alias("kind"))

    def outside(c: Column) -> Column:
        return (F.length(c["value"]) >= 5) & ~F.exists(base, lambda b: (b["start"] < c["end"]) & (b["end"] > c["start"]))

    def placed(pieces: Column) -> Column:
        seeds = F.transform(base, lambda b: F.struct(b["start"].alias("start"), b["end"].alias("end"), b["value"].alias("value"), b["kind"].alias("kind")))
        tokens = F.filter(F.transform(found_in(text, TOKEN, context=CONTEXT), core), outside)
        return F.transform(F.concat(seeds, tokens), lambda c: F.struct(c["start"].alias("start"), c["end"].alias("end"), c["value"].alias("value"), left_words(pieces, c["start"]).alias("words"), shape(c["value"]).alias("shape"), c["kind"].alias("kind")))

    pieces = F.regexp_extract_all(text, F.lit(rf"(?s).{{1,{PIECE}}}+"), F.lit(0))
    return F.filter(let(pieces, placed), lambda c: c["words"].isNotNull())


KEY = ["words", "shape"]


def reached(links: DataFrame, patterns: DataFrame) -> DataFrame:
    """(value, kind, score) of the instances of patterns."""
    miss = F.log(F.greatest(1 - F.col("confidence"), F.lit(1e-6)))
    return links.join(patterns, KEY).groupBy("value", "kind").agg((1 - F.exp(F.sum(miss))).alias("score"))


def scored(links: DataFrame, degree: DataFrame, known: DataFrame) -> DataFrame:
    """(words, shape, kind, seeds, confidence) of the patterns that ``known`` values support, after ``TURNS`` turns on the graph."""
    support = links.join(known, "value").groupBy(*KEY, "kind").agg(F.count_distinct("value").alias("seeds")).where(F.col("seeds") >= LEAST_SEEDS)
    support = stored(support, "support")
    scores, patterns = known, None
    for _ in range(TURNS):
        mass = links.join(scores, "value").groupBy(*KEY, "kind").agg(F.sum("score").alias("mass"))
        patterns = stored(mass.join(degree, KEY).join(support, [*KEY, "kind"]).select(*KEY, "kind", "seeds", (F.col("mass") / F.col("degree")).alias("confidence")), "patterns")
        scores = known.unionByName(reached(links, patterns).join(known, ["value", "kind"], "left_anti"))
    return patterns


def announcing(texts: DataFrame, edges: DataFrame, words: DataFrame, text: str) -> DataFrame:
    """Those of ``words`` (one row each) whose places in the corpus are mostly followed by a candidate.

    The words pass as a bitmap of fixed size over the pairs of each text, so only few pairs are aggregated and joined.
    """
    uses = edges.groupBy("words").agg(F.sum("n").alias("used"))
    split = words_of(F.coalesce(F.col(text), F.lit("")))
    pairs = F.zip_with(F.slice(F.col("w"), F.lit(1), F.size("w") - 1), F.slice(F.col("w"), F.lit(2), F.size("w") - 1), lambda a, b: F.concat_ws(" ", a, b))
    met = texts.select(split.alias("w")).select(F.explode(pairs).alias("words")).where(passes("words", sieve(words, "words")))
    stands = met.groupBy("words").agg(F.count("*").alias("stands"))
    return words.join(uses, "words").join(stands, "words").where(F.col("used") >= LEAST_SHARE * F.col("stands")).select("words")


def trusted_patterns(texts: DataFrame, edges: DataFrame, text: str) -> DataFrame | None:
    """(words, shape, kind, confidence) of all patterns that may discover identifiers, one kind each, as a stored table; None if there are none.

    What trusted patterns discover supports further patterns, in rounds until none is added.
    """
    links = edges.select(*KEY, "value")
    degree = stored(edges.groupBy(*KEY).agg(F.count("*").alias("degree")), "degree")
    seeds = stored(edges.where(F.col("kind").isNotNull()).select("value", "kind", F.lit(1.0).alias("score")).distinct(), "seeds")
    known, trusted, sure, n = seeds, None, None, 0
    while True:
        near = stored(scored(links, degree, known).where(F.col("confidence") >= LEAST_CONFIDENCE), "near")
        if near.isEmpty():
            return trusted
        if sure is None:
            likely = edges.groupBy("words").agg(F.count_distinct("value").alias("values")).where(F.col("values") >= LEAST_SEEDS)
            sure = stored(announcing(texts, edges, stored(likely.select("words"), "likely"), text), "sure")
        best = F.max(F.struct("confidence", "seeds", "kind"))
        found = near.join(sure, "words", "left_semi").groupBy(*KEY).agg(best.alias("best")).select(*KEY, "best.kind", "best.confidence")
        trusted = stored(found if trusted is None else trusted.unionByName(found.join(trusted, KEY, "left_anti")), "trusted")
        before, n = n, trusted.count()
        if n == before:
            return trusted
        fresh = stored(reached(links, trusted).join(seeds, "value", "left_anti"), "accepted")
        if fresh.isEmpty():
            return trusted
        known = seeds.unionByName(fresh)


def added_spans(held: DataFrame, trusted: DataFrame) -> DataFrame:
    """(row, added): the candidates under trusted patterns as spans, for rows that have any.

    A bitmap of the patterns leaves few candidates to explode and shuffle; the
    join is salted, as one pattern may announce a large share of them.
    """
    name = F.concat_ws("\x00", "words", "shape")
    named = trusted.withColumn("name", name)
    fresh = held.select("row", F.explode(F.filter("c", lambda c: c["kind"].isNull())).alias("c")).select("row", "c.start", "c.end", "c.words", "c.shape").withColumn("name", name)
    met = fresh.where(passes("name", sieve(named, "name"))).withColumn("salt", F.pmod(F.xxhash64("row", "start"), F.lit(SALTS)).cast("int"))
    spread = named.select("name", "kind", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    order = F.array_position(F.array(*map(F.lit, KINDS)), F.col("kind")).cast("int") - 1
    span = F.struct(F.col("start"), order.alias("order"), F.col("end"), F.col("kind"))
    return met.join(spread, ["name", "salt"]).groupBy("row").agg(F.array_sort(F.collect_list(span)).cast(SPAN).alias("added"))


def spans(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document row: ``doc_id, base, added``, arrays of (start, order, end, kind) in code points, ends exclusive.

    Null text is empty. Copies of a document support a pattern once, as seeds
    are counted by value. ``added`` never repeats or overlaps a base span;
    without trusted patterns it is empty. Other columns are not read.
    """
    texts = docs.select(F.col(doc_id).alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("t"))
    held = texts.withColumn("b", base_found(F.col("t"))).withColumn("c", candidates(F.col("t"), F.col("b"))).select(F.monotonically_increasing_id().alias("row"), "doc_id", bare_spans(F.col("b")).alias("base"), "c")
    held = stored(held, "pii")
    edges = held.select(F.explode("c").alias("c")).groupBy("c.words", "c.shape", "c.value").agg(F.max("c.kind").alias("kind"), F.count("*").alias("n"))
    trusted = trusted_patterns(texts, stored(edges, "edges"), "t")
    none = F.array().cast(SPAN)
    if trusted is None or trusted.isEmpty():
        return held.select("doc_id", "base", none.alias("added"))
    added = stored(added_spans(held, trusted), "added")
    return held.select("row", "doc_id", "base").join(added, "row", "left").select("doc_id", "base", F.coalesce("added", none).alias("added"))


def redacted(text: Column, found: Column) -> Column:
    """``text`` with each span replaced by its kind in angle brackets; overlapping spans count as one from the first."""
    state = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))

    def step(s: Column, x: Column) -> Column:
        more = F.concat(s["out"], text.substr(s["at"] + 1, x["start"] - s["at"]), F.lit("<"), x["kind"], F.lit(">"))
        return F.when(x["start"] < s["at"], s).otherwise(F.struct(x["end"].alias("at"), more.alias("out")))

    return F.aggregate(F.array_sort(found), state, step, lambda s: F.concat(s["out"], text.substr(s["at"] + 1, F.length(text))))
