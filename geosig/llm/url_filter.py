"""URL filters: rules first, then logistic regression on hashed character n-grams of host and path.

The labelled table is small by contract (its rows are counted and a bound is
enforced); the model is a vector of fixed length, so what reaches the tasks is
bounded whatever the table to be judged holds.

A null url, or one without ``://``, has empty host and path and is judged by the
model on an empty feature set, that is by its intercept. Repeated rows repeat, a null
page_id stays null, no pages give no rows, and without labelled rows every score is
one half. A url of any length is one row; its n-grams are a set of bounded numbers.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

DIMENSIONS = 1 << 15
MAX_LABELLED = 200_000

#: Fixed rules (host, path start, verdict); the longest that fits wins.
RULES = (
    ("org", "/", "allow"),
    ("example.org", "/es/", "block"),
    ("example.org", "/en/1", "block"),
    ("com", "/fr/", "allow"),
    ("com", "/de/", "block"),
)

#: Fixed words of the built-in labelled table, by what hosts of the kind usually deal in.
BLOCKED_WORDS = (
    "bingo", "jackpot", "roulette", "wager", "lottery", "slots", "betting", "casino",
    "pharmacy", "tablets", "meds", "steroid", "dosage", "pills", "slimming", "nutra",
    "erotic", "escort", "nude", "webcam", "adult", "dating", "fetish", "hookup",
    "adserver", "popup", "banner", "tracker", "clicks", "sponsor", "affiliate", "ads",
    "spam", "bulk", "cheap", "replica", "payday", "loans", "miracle", "giveaway",
)
ALLOWED_WORDS = (
    "school", "library", "museum", "history", "science", "physics", "college", "lecture",
    "garden", "kitchen", "recipes", "weather", "travel", "railway", "mountain", "river",
    "news", "journal", "gazette", "weekly", "radio", "theatre", "music", "cinema",
    "council", "health", "clinic", "parish", "charity", "police", "transport", "harbour",
    "forum", "wiki", "notes", "studio", "bakery", "carpentry", "software", "language",
)


def labelled_urls(spark: SparkSession, blocked: tuple[str, ...] = BLOCKED_WORDS, allowed: tuple[str, ...] = ALLOWED_WORDS) -> DataFrame:
    """A small labelled table (url, blocked). Hosts of both labels have one word or two, with a hyphen or without, and the same paths, so only words tell them apart."""
    rows = []
    for label, words in ((1, blocked), (0, allowed)):
        for i, word in enumerate(words):
            for j, other in enumerate(words):
                if (i + 2 * j) % 3 == 0 or i == j:
                    host = word if i == j else f"{word}{'-' * ((i + j) % 2)}{other}"
                    rows.append((f"http://{('', 'www.', 'm.', 'blog.')[(i * j + j) % 4]}{host}.example.{('com', 'net', 'org')[(i + j) % 3]}/{('en', 'fr', 'de', 'es')[(i + 3 * j) % 4]}/{37 * i + j}", label))
    return spark.createDataFrame(rows, "url string, blocked int")


def url_parts(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path of a url."""
    rest = F.when(F.instr(url, "://") > 0, F.expr("substring(__url, instr(__url, '://') + 3)")).otherwise(F.lit(""))
    host = F.regexp_extract(rest, r"^([^/?#]*)", 1)
    host = F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return host, F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def with_parts(urls: DataFrame) -> DataFrame:
    host, path = url_parts(F.col("__url"))
    return urls.withColumn("__url", F.col("url")).withColumn("host", host).withColumn("path", path).drop("__url")


def features(host: str, path: str, dimensions: int = DIMENSIONS, sizes: tuple[int, ...] = (3, 4, 5)) -> np.ndarray:
    """Hashed distinct n-grams of the host, and of the path apart from it."""
    out = set()
    for kind, text in (("h", f"^{host}$"), ("p", f"^{path}$")):
        if len(text) > 2:
            for n in sizes:
                for i in range(len(text) - n + 1):
                    out.add(zlib.crc32(f"{kind}{text[i : i + n]}".encode()) % dimensions)
    return np.fromiter(out, np.int64, len(out))


@dataclass
class UrlModel:
    weights: np.ndarray
    intercept: float

    def score(self, host: str, path: str) -> float:
        at = features(host, path, len(self.weights))
        z = self.intercept + (self.weights[at].sum() / np.sqrt(len(at)) if len(at) else 0.0)
        return float(1 / (1 + np.exp(-z)))


def train(labelled: DataFrame, dimensions: int = DIMENSIONS, epochs: int = 150, rate: float = 2.0, ridge: float = 1e-4, most: int = MAX_LABELLED) -> UrlModel:
    """Full-batch logistic regression on (url, blocked). More than ``most`` rows raise: the table is meant to be small."""
    rows = with_parts(labelled.filter("url is not null and blocked is not null")).select("host", "path", F.col("blocked").cast("int")).distinct().limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"over {most} labelled urls")
    rows = sorted(map(tuple, rows))
    weights, bias = np.zeros(dimensions), 0.0
    if not rows:
        return UrlModel(weights, bias)
    sets = [features(h, p, dimensions) for h, p, _ in rows]
    y = np.array([r[2] for r in rows], float)
    row, col = np.repeat(np.arange(len(sets)), [len(s) for s in sets]), np.concatenate(sets)
    value = np.repeat(1 / np.sqrt(np.maximum([len(s) for s in sets], 1)), [len(s) for s in sets])
    share = np.where(y > 0, 0.5 / max(y.sum(), 1), 0.5 / max((1 - y).sum(), 1))  # both classes weigh the same
    for _ in range(epochs):
        z = bias + np.bincount(row, weights[col] * value, len(sets))
        slope = (1 / (1 + np.exp(-z)) - y) * share
        weights -= rate * 10 * (np.bincount(col, slope[row] * value, dimensions) + ridge * weights)
        bias -= rate * slope.sum()
    return UrlModel(weights, bias)


def _rule(host: Column, path: Column, rules: tuple) -> tuple[Column, Column]:
    """The longest rule that fits, and its verdict."""
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for h, p, v in sorted(rules, key=lambda r: (len(r[0]) + len(r[1]), r[0])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        name, verdict = F.when(fits, h + p).otherwise(name), F.when(fits, v).otherwise(verdict)
    return name, verdict


def judge_urls(pages: DataFrame, labelled: DataFrame, rules: tuple = RULES, cut_at: float = 0.5) -> DataFrame:
    """page_id, host, path, rule, verdict, score: rules decide where one fits, the model elsewhere (block from ``cut_at``)."""
    model = train(labelled)
    parts = with_parts(pages.select("page_id", "url")).drop("url")

    def score(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            values = [model.score(h, p) for h, p in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(values, pa.float64())], [*batch.schema.names, "score"])

    scored = parts.mapInArrow(score, f"page_id {dict(parts.dtypes)['page_id']}, host string, path string, score double")
    rule, verdict = _rule(F.col("host"), F.col("path"), rules)
    return scored.withColumn("rule", rule).withColumn("verdict", F.coalesce(verdict, F.when(F.col("score") >= cut_at, "block").otherwise("allow"))).select("page_id", "host", "path", "rule", "verdict", "score")
