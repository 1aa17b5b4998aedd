"""URL filtering: host and path rules first, then logistic regression on hashed character n-grams.

The model is trained on the driver from a small labelled URL table, so its
size is fixed by ``BUCKETS``; scoring is a map without any shuffle.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spillway.llm.shared import plain

BUCKETS, SIZES = 1 << 15, (3, 4, 5)
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

#: The small labelled table, 1 for addresses to block.
LABELLED = (
    *((u, 1) for u in (
        "https://spam-farm.example.org/en/17", "http://www.spam-farm.example.com/fr/2", "http://spamfarm.example.net/de/8",
        "https://cheap-pills.example.com/en/4", "http://www.cheap-pills.example.org/fr/176/", "https://cheap-pills.example.net/es/9?page=2",
        "http://buy-pills-online.example.com/order", "https://pills-discount.example.net/cheap/now", "http://casino-bonus.example.com/win",
        "https://www.online-casino.example.org/free/spins", "http://free-casino.example.net/en/jackpot", "https://best-poker-bonus.example.com/play",
        "http://adult-cams.example.com/live", "https://xxx-video.example.net/free", "http://hot-sex-chat.example.org/cam/1",
        "https://cheap-replica-watches.example.com/shop", "http://replica-bags.example.net/cheap", "https://payday-loans-fast.example.com/apply",
        "http://quick-loan.example.org/cash/now", "https://link-farm.example.net/links/9", "http://seo-link-farm.example.com/buy-links",
        "https://download-crack.example.net/keygen", "http://free-warez.example.com/crack/serial", "https://torrent-warez.example.org/keygen/7",
        "http://win-free-prize.example.com/click", "https://click-bonus.example.net/free-prize", "http://miracle-diet-pills.example.com/buy",
        "https://viagra-cheap.example.org/en/1", "http://spam-links.example.com/en/33", "https://bet-bonus.example.net/casino/9",
    )),
    *((u, 0) for u in (
        "https://www.library.example.org/en/history", "http://blog.garden.example.com/en/471", "https://news.example.net/fr/2021/05/article.html",
        "http://docs.example.com/en/guide/index.html", "https://m.weather.example.net/de/25#top", "http://thther.example.org/fr/414",
        "https://blog.tionsh.example.net/es/533/", "https://therin.example.net/en/770", "http://www.museum.example.org/en/visit",
        "https://shop.books.example.com/en/novels/12", "http://recipes.example.net/fr/soupe/8", "https://university.example.org/en/courses/101",
        "http://blog.theren.example.net/en/455?utm_source=feed", "https://www.ththwh.example.org/en/471", "http://science.example.com/en/physics/3",
        "https://music.example.net/es/notas/5", "http://city.example.org/de/rathaus", "https://travel.example.com/en/paris/2.html",
        "http://therha.example.com/en/676", "https://forum.example.net/en/thread/920", "http://health.example.org/en/advice/14",
        "https://www.thernd.example.com/de/612", "http://code.example.net/project/readme", "https://sports.example.com/en/football/88",
        "http://thering.example.com/en/328/", "https://maps.example.org/en/region/6", "http://blog.ththan.example.net/en/625.html",
        "https://films.example.net/fr/critique/31", "http://www.school.example.org/en/calendar", "https://radio.example.com/es/programa/7",
        "http://ththed.example.org/de/252", "https://art.example.net/en/gallery/44", "http://bank.example.com/en/contact", "https://m.therou.example.com/en/474.html",
    )),
)


def host_and_path(url: Column) -> tuple[Column, Column]:
    """The host (A-Z lower-cased) and path of an address; both empty if it is null or has no ``://``."""
    mark = F.coalesce(F.instr(url, "://"), F.lit(0))
    rest = F.when(mark > 0, url.substr(mark + 3, F.length(url))).otherwise("")
    return F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), UPPER, LOWER), F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def matching_rule(host: Column, path: Column, rules: list[tuple[str, str, str]]) -> tuple[Column, Column]:
    """(rule, action) of the longest fitting rule, both null if none fits; of equally long ones the first listed."""
    name, action = F.lit(None).cast("string"), F.lit(None).cast("string")
    for act, h, p in sorted(reversed(rules), key=lambda r: len(r[1] + r[2])):
        fits = ((host == h) | host.endswith(f".{h}")) & path.startswith(p)
        name, action = F.when(fits, h + p).otherwise(name), F.when(fits, act).otherwise(action)
    return name, action


def gram_buckets(text: pa.Array, salt: int) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of all character n-grams (of code points, with an end mark on each side) and the row of each."""
    data = np.frombuffer("".join(text.to_pylist()).encode("utf-32-le"), "<u4")
    n = pc.utf8_length(text).to_numpy().astype(np.int64)
    padded = np.full(len(data) + 2 * len(n), 1, np.uint64)  # each text between two marks
    row = np.repeat(np.arange(len(n)), n)
    padded[np.arange(len(data)) + 2 * row + 1] = data
    owner = np.repeat(np.arange(len(n)), n + 2)
    buckets, rows = [], []
    with np.errstate(over="ignore"):
        for k in SIZES:
            m = len(padded) - k + 1
            if m <= 0:
                continue
            h = np.full(m, salt * 8 + k, np.uint64)
            for i in range(k):
                h = (h ^ padded[i : i + m]) * np.uint64(0x100000001B3)
            inside = owner[:m] == owner[k - 1 :]
            buckets.append(((h ^ (h >> np.uint64(29))) % np.uint64(BUCKETS)).astype(np.int64)[inside])
            rows.append(owner[:m][inside])
    return (np.concatenate(buckets), np.concatenate(rows)) if buckets else (np.zeros(0, np.int64),) * 2


def features(host: pa.Array, path: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bucket, row, value): each n-gram once per row and side, rows scaled to length one."""
    parts = [gram_buckets(plain(x), salt) for salt, x in enumerate((host, path))]
    key = np.unique(np.concatenate([r * BUCKETS + b for b, r in parts]))
    row, bucket = key // BUCKETS, key % BUCKETS
    count = np.bincount(row, minlength=len(host))
    return bucket, row, 1 / np.sqrt(count[row])


ADDRESS = re.compile(r"[^/?#]*")
PATH = re.compile(r"[^?#]*")


def split_address(url: str) -> tuple[str, str]:
    """The same as :func:`host_and_path` for one address."""
    _, mark, rest = url.partition("://")
    host = ADDRESS.match(rest if mark else "")[0]
    return host.translate(str.maketrans(UPPER, LOWER)), PATH.match(rest[len(host) :] if mark else "")[0]


def probabilities(weights: np.ndarray, host: pa.Array, path: pa.Array) -> np.ndarray:
    bucket, row, value = features(host, path)
    return 1 / (1 + np.exp(-np.bincount(row, value * weights[bucket], len(host)) - weights[-1]))


def evaluate(weights: np.ndarray, labelled, threshold: float = 0.5) -> dict[str, float]:
    """Accuracy, precision and recall of blocking on a labelled table of addresses."""
    host, path = zip(*(split_address(u) for u, _ in labelled), strict=True)
    told = probabilities(weights, pa.array(host), pa.array(path)) >= threshold
    true = np.array([bool(y) for _, y in labelled])
    both = (told & true).sum()
    return {"accuracy": float((told == true).mean()), "precision": float(both / max(1, told.sum())), "recall": float(both / max(1, true.sum()))}


def train(labelled=LABELLED, rounds: int = 400, rate: float = 2.0, penalty: float = 1e-3) -> np.ndarray:
    """Weights by full-batch gradient descent, the bias last. Deterministic; no labels give weights of zero."""
    w = np.zeros(BUCKETS + 1)
    if not labelled:
        return w
    host, path = zip(*(split_address(u) for u, _ in labelled), strict=True)
    bucket, row, value = features(pa.array(host), pa.array(path))
    y = np.array([float(label) for _, label in labelled])
    for _ in range(rounds):
        z = np.bincount(row, value * w[bucket], len(y)) + w[-1]
        gap = 1 / (1 + np.exp(-z)) - y
        w[:-1] -= rate * (np.bincount(bucket, value * gap[row], BUCKETS) / len(y) + penalty * w[:-1])
        w[-1] -= rate * gap.mean()
    return w


def scorer(spark, weights: np.ndarray):
    """An Arrow UDF (host, path) -> probability that the address should be blocked."""
    held = spark.sparkContext.broadcast(weights)

    @F.arrow_udf("double")
    def score(host: pa.Array, path: pa.Array) -> pa.Array:
        return pa.array(probabilities(held.value, host, path))

    return score


def judge(pages: DataFrame, rules: list[tuple[str, str, str]], weights: np.ndarray, *, url: str = "url", threshold: float = 0.5) -> DataFrame:
    """``pages`` with a struct column ``judged``: host, path, rule, probability, verdict (allow or block).

    Null addresses and those without ``://`` have an empty host and path and
    are judged by the bias alone. Existing columns stay; one named ``judged``
    is replaced.
    """
    host, path = host_and_path(F.col(url))
    rule, action = matching_rule(host, path, rules)
    p = scorer(pages.sparkSession, weights)(host, path)
    verdict = F.coalesce(action, F.when(p >= threshold, "block").otherwise("allow"))
    return pages.withColumn("judged", F.struct(host.alias("host"), path.alias("path"), rule.alias("rule"), p.alias("probability"), verdict.alias("verdict")))


def keep_allowed(pages: DataFrame, rules, weights, *, url: str = "url") -> DataFrame:
    return judge(pages, rules, weights, url=url).where(F.col("judged.verdict") == "allow").drop("judged")
