"""Judge urls by host and path rules, and by logistic regression on hashed character n-grams."""

from __future__ import annotations

import csv
import os
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from conflate.llm.text import table

# The rules as (verdict, host, path).
RULES = [
    ("allow", "com", "/"),
    ("block", "example.com", "/en/"),
    ("allow", "www.example.com", "/en/"),
    ("block", "net", "/es/"),
    ("block", "net", "/fr/"),
]

LABELS = os.path.join(os.path.dirname(os.path.abspath(__file__)), "url_labels.csv")


@lru_cache(maxsize=4)
def labelled_urls(path: str = LABELS) -> tuple[tuple[str, int], ...]:
    """The small labelled url table as (url, 1 if it is to be blocked); it is read on the driver only."""
    with open(path, encoding="utf-8", newline="") as f:
        return tuple((r["url"], int(r["blocked"])) for r in csv.DictReader(f))


def host_of(url: Column) -> Column:
    """From the first ``://`` up to ``/ ? #`` or the end, A-Z lower-cased; null or no ``://``: empty."""
    after = F.substring_index(_after_scheme(url), "/", 1)
    host = F.substring_index(F.substring_index(after, "?", 1), "#", 1)
    return F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def path_of(url: Column) -> Column:
    """What follows the host, up to ``?``, ``#`` or the end."""
    rest = F.substring_index(F.substring_index(_after_scheme(url), "?", 1), "#", 1)
    at = F.instr(rest, "/")
    return F.when(at > 0, rest.substr(at, F.length(rest))).otherwise("")


def _after_scheme(url: Column) -> Column:
    u = F.coalesce(url, F.lit(""))
    at = F.instr(u, "://")
    return F.when(at > 0, u.substr(at + 3, F.length(u))).otherwise("")


def longest_rule(host: Column, path: Column, rules: list[tuple[str, str, str]] = RULES) -> Column:
    """Struct ``(rule, verdict)`` of the longest rule whose host or parent domain and path prefix fit."""
    out = F.lit(None).cast("struct<rule:string,verdict:string>")
    for verdict, h, p in sorted(rules, key=lambda r: len(r[1]) + len(r[2])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        out = F.when(fits, F.struct(F.lit(h + p).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(out)
    return out


def ngram_slots(host: str, path: str, bits: int = 16, lo: int = 3, hi: int = 5) -> np.ndarray:
    """Hash slots of the distinct character n-grams; host and path grams differ by a mark, digits fold to 0."""
    grams = set()
    for mark, part in ((b"h", host), (b"p", path)):
        s = b"^" + part.encode("utf-8", "replace").translate(_DIGITS) + b"$"
        for n in range(lo, hi + 1):
            grams.update(mark + s[i : i + n] for i in range(len(s) - n + 1))
    return np.fromiter((zlib.crc32(g) & ((1 << bits) - 1) for g in sorted(grams)), dtype=np.int64, count=len(grams))


_DIGITS = bytes.maketrans(b"123456789", b"000000000")


def split_url(url: str | None) -> tuple[str, str]:
    """Host and path of one url, by the same rules as the column forms; for the training table."""
    _, found, rest = (url or "").partition("://")
    if not found:
        return "", ""
    cut = min([i for i in (rest.find(c) for c in "/?#") if i >= 0], default=len(rest))
    host, path = rest[:cut], rest[cut:]
    path = path[: min([i for i in (path.find(c) for c in "?#") if i >= 0], default=len(path))]
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in host), path


@lru_cache(maxsize=4)
def train(labelled: tuple[tuple[str, int], ...], bits: int = 16, epochs: int = 1000, rate: float = 5.0, l2: float = 1e-4) -> tuple[np.ndarray, float]:
    """Full-batch gradient descent on the labelled table; deterministic."""
    rows = [ngram_slots(*split_url(u), bits=bits) for u, _ in labelled]
    y = np.array([v for _, v in labelled], dtype=float)
    w, b = np.zeros(1 << bits), 0.0
    for _ in range(epochs):
        z = np.array([w[r].sum() / np.sqrt(max(1, len(r))) for r in rows]) + b
        err = 1 / (1 + np.exp(-z)) - y
        grad = np.zeros_like(w)
        for r, e in zip(rows, err, strict=True):
            grad[r] += e / np.sqrt(max(1, len(r)))
        w -= rate * (grad / len(rows) + l2 * w)
        b -= rate * err.mean()
    return w.astype(np.float32), float(b)


def probability(model: tuple[np.ndarray, float], host: str, path: str) -> float:
    """The regression's probability that a url is to be blocked."""
    w, b = model
    slots = ngram_slots(host, path)
    return float(1 / (1 + np.exp(-(w[slots].sum() / np.sqrt(max(1, len(slots))) + b))))


def judge_urls(pages: DataFrame, rules: list[tuple[str, str, str]] = RULES, labelled: tuple[tuple[str, int], ...] | None = None) -> DataFrame:
    """Verdict for every row of ``pages(page_id, url)``; map-only.

    Returns ``page_id, host, path, rule, verdict, block_probability``. The longest fitting rule
    decides; without one, the regression does (block at 0.5 or more), fitted on ``labelled`` (url, 1 to block) pairs, by default the table beside this module. A null url, or one
    without ``://``, has an empty host and path and is judged by the model like any other.
    Repeated rows are judged alike; other columns are ignored.
    """
    w, b = train(tuple(labelled) if labelled is not None else labelled_urls())

    def prob(frames: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
        for hosts, paths in frames:
            memo: dict[tuple[str, str], float] = {}
            out = []
            for h, p in zip(hosts, paths, strict=True):
                key = (h, p.translate(_DIGIT_STR))
                if key not in memo:
                    memo[key] = probability((w, b), h, p)
                out.append(memo[key])
            yield pd.Series(out, dtype="float64")

    model = F.pandas_udf(prob, "double")
    parts = pages.select("page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    scored = parts.select("*", longest_rule(F.col("host"), F.col("path"), rules).alias("r"), model("host", "path").alias("block_probability"))
    return scored.select(
        "page_id", "host", "path", F.col("r.rule").alias("rule"),
        F.coalesce("r.verdict", F.when(F.col("block_probability") >= 0.5, "block").otherwise("allow")).alias("verdict"),
        "block_probability",
    )


_DIGIT_STR = str.maketrans("123456789", "000000000")


def op10_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge_urls(table(spark, sf_dir, "pages"))
