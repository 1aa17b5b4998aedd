"""Secret scanning through a trigram index.

Each rule's regular expression gives a Boolean query over trigrams that any
match must hold; of a long word the first and the last are enough. The index
is a stored table of posting rows (trigram, document) in the order of
trigrams, for the trigrams that a set of rules names; it serves any rules
whose trigrams it has. Lists are intersected as bit sets per document, and
only candidates are searched with the rule itself. Rules without mandatory
trigrams search every text.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spillway.llm.native_spans import SPAN, as_kind, found_in, let
from spillway.llm.shared import stored

#: The base rules, (kind, pattern, group that must be long, its least length).
BASE_RULES = (
    ("assign", r"""(?i:(password|passwd|secret|token|api_?key))["']?+\x20*+[:=]\x20*+["']?+([A-Za-z0-9+/_.=-]++)""", 2, 12),
    ("access", r"AKIA[A-Z0-9]++", 0, 18),
    ("hex", r"(?<![0-9a-f])[0-9a-f]{16,}+", 0, 16),
)
#: Well-known public token formats that the method adds.
ADDED_RULES = (
    ("github", r"gh[pousr]_[A-Za-z0-9]++", 0, 40),
    ("slack", r"xox[abprs]-[A-Za-z0-9-]++", 0, 20),
    ("google", r"AIza[A-Za-z0-9_-]++", 0, 39),
    ("stripe", r"sk_live_[A-Za-z0-9]++", 0, 24),
    ("jwt", r"eyJ[A-Za-z0-9_-]++\.eyJ[A-Za-z0-9_-]++\.[A-Za-z0-9_-]++", 0, 40),
    ("private", r"-----BEGIN (?:[A-Z]++ ){0,4}?PRIVATE KEY-----", 0, 0),
)
KINDS = tuple(r[0] for r in BASE_RULES)

#: Literal alternatives are followed up to this number; beyond it the expression ends there and a new one begins.
MOST_STRINGS = 64
WORD_BITS = 60
#: Trigrams that a query takes of one string, and parts in which the postings of one trigram are written.
MOST_TRIGRAMS, SALTS = 2, 16


class Reader:
    """Reads a regular expression into a tree: lists of ("one", characters or None), ("any of", trees), ("repeat", least, most, tree) and ("empty",).

    Knows literals, escapes, classes, groups, alternatives, repeats of all
    kinds, anchors and assertions; a class that isn't a few literals is None.
    """

    FEW = 5

    def __init__(self, pattern: str):
        self.p, self.at = pattern, 0

    def take(self, n: int = 1) -> str:
        out = self.p[self.at : self.at + n]
        if len(out) < n:
            raise ValueError(f"the expression ends too early: {self.p}")
        self.at += n
        return out

    def next_is(self, s: str) -> bool:
        if self.p.startswith(s, self.at):
            self.at += len(s)
            return True
        return False

    def tree(self) -> list:
        trees = [[]]
        while self.at < len(self.p) and self.p[self.at] != ")":
            if self.next_is("|"):
                trees.append([])
            else:
                trees[-1].append(self.repeated(self.item()))
        return trees[0] if len(trees) == 1 else [("any of", trees)]

    def whole(self) -> list:
        out = self.tree()
        if self.at < len(self.p):
            raise ValueError(f"a bracket too many: {self.p}")
        return out

    def item(self) -> tuple:
        c = self.take()
        if c == "(":
            aside = False
            if self.next_is("?"):
                aside = any(map(self.next_is, ("=", "!", "<=", "<!")))
                if not aside and not self.next_is(">"):
                    while self.p[self.at : self.at + 1] != ")" and self.take() not in ":>":  # flags or a name
                        pass
            inner = self.tree()
            if self.take() != ")":
                raise ValueError(f"an open bracket: {self.p}")
            return ("empty",) if aside else ("any of", [inner])
        if c == "[":
            return ("one", self.members())
        if c in "^$":
            return ("empty",)
        if c == ".":
            return ("one", None)
        return self.escape() if c == "\\" else ("one", {c})

    def escape(self) -> tuple:
        c = self.take()
        if c == "x":
            return ("one", {chr(int(self.take(2), 16))})
        if c in "bBAzZG":
            return ("empty",)
        if c in "pP":
            self.at = self.p.index("}", self.at) + 1
        return ("one", {{"n": "\n", "t": "\t", "r": "\r"}.get(c, c)}) if not c.isalnum() or c in "ntr" else ("one", None)

    def members(self) -> set[str] | None:
        out, wide, first = set(), self.next_is("^"), True
        while first or self.p[self.at] != "]":
            first, c = False, self.take()
            kind = self.escape() if c == "\\" else ("one", {c})
            if kind[0] == "empty" or kind[1] is None:
                wide = True
            elif self.p[self.at] == "-" and self.p[self.at + 1] != "]":
                self.take()
                if self.take() == "\\":
                    self.escape()
                wide = True
            else:
                out |= kind[1]
        self.take()
        return None if wide or len(out) > self.FEW else out

    def repeated(self, item: tuple) -> tuple:
        m = REPEAT.match(self.p, self.at)
        if not m:
            return item
        self.at = m.end()
        sign = m[0][0]
        if sign == "{":
            least, most = int(m["least"]), int(m["most"] or 1 << 30) if m["to"] else int(m["least"])
        else:
            least, most = {"*": (0, 1 << 30), "+": (1, 1 << 30), "?": (0, 1)}[sign]
        return ("repeat", least, most, [item])


REPEAT = re.compile(r"(?:[*+?]|\{(?P<least>[0-9]+)(?P<to>,(?P<most>[0-9]*))?\})[?+]?")


def spaced(n: int) -> list[int]:
    """At most ``MOST_TRIGRAMS`` of ``n`` places, the first and the last among them."""
    return list(range(n)) if n <= MOST_TRIGRAMS else [(n - 1) * i // (MOST_TRIGRAMS - 1) for i in range(MOST_TRIGRAMS)]


def trigram_query(pattern: str) -> list[list[frozenset[str]]]:
    """The mandatory trigrams of a regular expression, lower-cased.

    All members of the outer list must hold; one alternative of each; all
    trigrams of that. An empty list means that nothing is mandatory.
    """
    needs: list[list[frozenset[str]]] = []

    def flush(strings: set[str]) -> set[str]:
        alternatives = {frozenset(s[i : i + 3] for i in spaced(len(s) - 2)) for s in strings}
        if alternatives and all(alternatives):
            needs.append([a for a in alternatives if not any(b < a for b in alternatives)])
        return {""}

    def exact(tree) -> set[str] | None:
        """All strings that a subtree matches, if they are few."""
        out = {""}
        for kind, *arg in tree:
            if kind == "one":
                new = {c.lower() for c in arg[0]} if arg[0] is not None else None
            elif kind == "any of":
                parts = [exact(b) for b in arg[0]]
                new = None if None in parts else set().union(*parts)
            elif kind == "repeat" and arg[1] == 1:
                new = exact(arg[2])
                new = new if new is None or arg[0] else new | {""}
            elif kind == "empty":
                new = {""}
            else:
                return None
            if new is None or len(out) * len(new) > MOST_STRINGS:
                return None
            out = {a + b for a in out for b in new}
        return out

    def walk(tree, now: set[str]) -> set[str]:
        for item in tree:
            kind, *arg = item
            few = exact([item])
            if few is not None and len(now) * len(few) <= MOST_STRINGS:
                now = {a + b for a in now for b in few}
            elif kind == "any of" and len(arg[0]) == 1:
                now = walk(arg[0][0], now)
            elif kind == "repeat" and arg[0] >= 1:
                now = flush(walk(arg[2], now))
            else:
                now = flush(now)
        return now

    flush(walk(Reader(pattern).whole(), {""}))
    return needs


def queries_of(rules) -> tuple[dict[int, list], list[str]]:
    """The trigram queries of the rules that have one, by number, and all trigrams that they name."""
    queries = {i: q for i, r in enumerate(rules) if (q := trigram_query(r[1]))}
    return queries, sorted({g for q in queries.values() for need in q for alternative in need for g in alternative})


def trigram_index(docs: DataFrame, rules, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(trigram, doc_id): which documents hold each trigram that ``rules`` name, in either case; stored in the order of trigrams.

    Null text holds none; rows that share an id share postings. The postings
    of a frequent trigram are dealt into parts by document.
    """
    _, trigrams = queries_of(rules)
    texts = docs.select(F.col(doc_id).alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("t"))
    held = let(F.lower("t"), lambda low: F.array_compact(F.array(*(F.when(F.contains(low, F.lit(g)), F.lit(g)) for g in trigrams))) if trigrams else F.array().cast("array<string>"))
    rows = texts.select(F.explode(held).alias("trigram"), "doc_id")
    dealt = rows.repartition("trigram", F.pmod(F.xxhash64("doc_id"), F.lit(SALTS))).sortWithinPartitions("trigram", "doc_id")
    return stored(dealt, "postings")


def candidates(index: DataFrame, rules) -> DataFrame:
    """(doc_id, rules): the numbers of the rules whose trigram query a document satisfies, as bits of ``rules``."""
    queries, trigrams = queries_of(rules)
    if not queries:
        return index.select("doc_id", F.lit(0).alias("rules")).where("false")
    number = {g: i for i, g in enumerate(trigrams)}
    numbered = index.where(F.col("trigram").isin(trigrams)).withColumn("t", F.array_position(F.array(*map(F.lit, trigrams)), F.col("trigram")) - 1)
    words = range(-(-len(trigrams) // WORD_BITS))
    bit = F.call_function("shiftleft", F.lit(1).cast("bigint"), (F.col("t") % WORD_BITS).cast("int"))
    sets = numbered.groupBy("doc_id").agg(*(F.coalesce(F.bit_or(F.when(F.floor(F.col("t") / WORD_BITS) == w, bit)), F.lit(0)).alias(f"w{w}") for w in words))

    def holds(alternative: frozenset[str]) -> Column:
        out = F.lit(True)
        for w in words:
            mask = sum(1 << number[g] % WORD_BITS for g in alternative if number[g] // WORD_BITS == w)
            if mask:
                out &= F.col(f"w{w}").bitwiseAND(F.lit(mask).cast("bigint")) == mask
        return out

    fits = F.lit(0)
    for i, query in queries.items():
        every = F.lit(True)
        for need in query:
            some = F.lit(False)
            for alternative in need:
                some |= holds(alternative)
            every &= some
        fits = fits + F.when(every, 1 << i).otherwise(0)
    return sets.select("doc_id", fits.alias("rules")).where(F.col("rules") > 0)


def rule_spans(text: Column, rule, order: int) -> Column:
    kind, pattern, group, least = rule
    return as_kind(F.filter(found_in(text, pattern, group), lambda s: F.length(s["shown"]) >= least), kind, order)


def spans(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", rules=BASE_RULES + ADDED_RULES, index: DataFrame | None = None) -> DataFrame:
    """One row per document row: ``doc_id, found``, an array of (start, order, end, kind); order is the rule's number.

    Null text is empty; a null id is looked up like any other. Rows that share
    an id share candidates, which only costs time. Spans of different rules may
    overlap and start together; they stay in the order of rules. ``index`` is a
    :func:`trigram_index` of the same documents whose trigrams cover the rules'
    (made here if there is none). The candidates are stored first, so that they
    are broadcast only if they are known to be small.
    """
    texts = docs.select(F.col(doc_id).alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("t"))
    index = trigram_index(docs, rules, doc_id=doc_id, text=text) if index is None else index
    listed = stored(candidates(index, rules).select(F.col("doc_id").alias("c"), "rules"), "secrets")
    joined = texts.join(listed, F.col("doc_id").eqNullSafe(F.col("c")), "left").drop("c")
    none = F.array().cast(SPAN)
    every = []
    for i, rule in enumerate(rules):
        found = rule_spans(F.col("t"), rule, i)
        every.append(F.when(F.col("rules").bitwiseAND(1 << i) > 0, found).otherwise(none) if trigram_query(rule[1]) else found)
    return joined.select("doc_id", F.concat(*every).alias("found"))
