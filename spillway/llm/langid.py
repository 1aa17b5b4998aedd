"""Language identification by compression.

Each language has a zstandard dictionary of raw training text. Texts are
lower-cased and everything but letters becomes a space, as layout, digits and
shouting say nothing about a language. A text is then cut into pieces, every piece is compressed with every dictionary, and the language
with the smallest sum wins. Pieces keep the dictionary's share of the work
alike at every length, so a long text is judged by all of its content. The
margin is the saving against the runner-up; texts with narrow margins are
rejected by :func:`accepted`.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import pyarrow as pa
import regex
import zstandard
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spillway.llm.shared import bounded_batches

#: Training bounds for each language: texts, characters of each, dictionary bytes. There is no bound on languages.
SAMPLE_TEXTS, SAMPLE_CHARS, DICTIONARY_BYTES = 256, 2_000, 64 << 10
#: Parts of a language's texts in which the sample is drawn first, and languages whose dictionaries are open at once.
SALTS, OPEN_LANGUAGES = 32, 64
LEVEL, PIECE_BYTES = 6, 2_048
#: A text is rejected if it is smaller under its language by less than this share than under the next.
NARROW = 0.001

NOT_LETTERS = regex.compile(r"[^\p{L}]+")

PREDICTION = "struct<lang_pred:string,score:double,margin:double>"


def folded(text: str) -> str:
    return NOT_LETTERS.sub(" ", text.lower())


def train(labelled: DataFrame, *, text: str = "text", lang: str = "lang") -> dict[str, bytes]:
    """One raw dictionary per language from a bounded, repeatable sample.

    For each language the ``SAMPLE_TEXTS`` distinct texts with the least
    content hash give an equal share of the dictionary each, of their first
    ``SAMPLE_CHARS`` characters at most: 256 bytes if there are so many texts.
    Null or empty texts and null languages teach nothing; repeated texts count
    once. Window limits are pushed below the shuffle and hold in parts of a
    language first, so no task sees more than a few thousand hashes.
    """
    rows = labelled.where(F.col(lang).isNotNull() & (F.length(text) > 0)).select(F.col(lang).alias("lang"), F.xxhash64(text).alias("h"), F.substring(text, 1, SAMPLE_CHARS).alias("t"))
    least = rows.groupBy("lang", "h").agg(F.lit(1).alias("one")).select("lang", "h", F.pmod("h", F.lit(SALTS)).alias("salt"))
    least = least.withColumn("r", F.row_number().over(Window.partitionBy("lang", "salt").orderBy("h"))).where(F.col("r") <= SAMPLE_TEXTS)
    least = least.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy("h"))).where(F.col("r") <= SAMPLE_TEXTS)
    limits = labelled.sparkSession.createDataFrame([(r["lang"], r["top"]) for r in least.groupBy("lang").agg(F.max("h").alias("top")).collect()], "lang string, top bigint")
    sampled = rows.join(F.broadcast(limits), "lang").where(F.col("h") <= F.col("top"))  # one row a language
    kept = defaultdict(list)
    for r in sampled.groupBy("lang", "h").agg(F.min("t").alias("t")).collect():
        kept[r["lang"]].append((r["h"], r["t"]))
    out: dict[str, bytes] = {}
    for name in sorted(kept):
        texts = [t for _, t in sorted(kept[name])]
        share = max(64, DICTIONARY_BYTES // len(texts))
        out[name] = b" ".join(folded(t).encode()[:share] for t in texts)[:DICTIONARY_BYTES]
    return out


def classifier(spark, dictionaries: dict[str, bytes]):
    """An Arrow UDF text -> (lang_pred, score, margin).

    ``lang_pred`` is ``und`` with score and margin 0 for texts that are null or
    have no letter, or if nothing was learned. Equal sizes go to the language
    first in order. ``margin`` is 1 - smallest/second size (1 with one
    language). Rows are independent, repeated ones get the same prediction.
    """
    bounded_batches(spark)
    held = spark.sparkContext.broadcast(sorted(dictionaries.items()))

    def opened(some: list[tuple[str, bytes]]) -> list[tuple]:
        coders = []
        for name, data in some:
            d = zstandard.ZstdCompressionDict(data, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            d.precompute_compress(level=LEVEL)
            coders.append((name, zstandard.ZstdCompressor(level=LEVEL, dict_data=d, write_content_size=False, write_checksum=False, write_dict_id=False).compress))
        return coders

    @F.arrow_udf(PREDICTION)
    def classify(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        blocks = [held.value[i : i + OPEN_LANGUAGES] for i in range(0, len(held.value), OPEN_LANGUAGES)]
        coders = opened(blocks[0]) if len(blocks) == 1 else None
        for batch in batches:
            least: list[list] = [[] for _ in batch]  # the two smallest sizes of each text so far
            for block in blocks:
                now = coders or opened(block)
                for i, t in enumerate(batch):
                    t = folded(t.as_py() or "").encode()
                    if t.strip():
                        pieces = [t[i : i + PIECE_BYTES] for i in range(0, len(t), PIECE_BYTES)]
                        least[i] = sorted(least[i] + [(sum(len(code(p)) for p in pieces), name) for name, code in now])[:2]
            best, score, margin = [], [], []
            for sizes in least:
                m = 0.0 if not sizes else 1 - sizes[0][0] / sizes[1][0] if len(sizes) > 1 else 1.0
                best.append(sizes[0][1] if sizes else "und")
                margin.append(m)
                score.append(m / (m + 0.02))
            yield pa.StructArray.from_arrays([pa.array(best, pa.string()), pa.array(score, pa.float64()), pa.array(margin, pa.float64())], ["lang_pred", "score", "margin"])

    return classify


def accepted(prediction: Column, narrow: float = NARROW) -> Column:
    """Whether a prediction stands: a language was found and its margin isn't narrow."""
    return (prediction["lang_pred"] != "und") & (prediction["margin"] >= narrow)


def keep_identified(docs: DataFrame, dictionaries: dict[str, bytes], *, text: str = "text", narrow: float = NARROW) -> DataFrame:
    """``docs`` without the rows whose language is rejected; columns and other rows stay."""
    return docs.where(accepted(classifier(docs.sparkSession, dictionaries)(F.col(text)), narrow))
