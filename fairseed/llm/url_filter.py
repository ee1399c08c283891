"""URL filter: host and path rules first, gradient-boosted trees on lexical features for the rest.

The labelled URLs are those that the rules decide: their verdicts teach the trees how blocked and
allowed addresses look, and the trees judge the addresses that no rule fits. Training takes a bounded
sample; scoring is one pass without a shuffle.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from fairseed.llm.boosting import Forest, fit_forest
from fairseed.llm.common import LOWER, UPPER, hashed_share

#: Fixed values: (host, path, verdict).
RULES = (("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow"))
#: Most URLs that training takes; larger tables give the ones whose hashed ids come first.
SAMPLE = 20_000
BLOCK_AT = 0.5
#: Rows that a suffix counts as having beside its own, with the overall share of blocked ones.
PRIOR = 4.0
#: Parts of the sample for suffix statistics.
PARTS = 5


def split_url(url: Column) -> tuple[Column, Column]:
    """(host, path); both empty without ``://``."""
    u = F.coalesce(url, F.lit(""))
    has = u.contains("://")
    rest = F.when(has, F.regexp_replace(u, r"(?s)^.*?://", "")).otherwise("")
    host = F.translate(F.regexp_extract(rest, r"(?s)^([^/?#]*)", 1), UPPER, LOWER)
    path = F.regexp_extract(rest, r"(?s)^[^/?#]*([^?#]*)", 1)
    return host, path


def rule_of(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule that fits, else nulls. A rule fits its host and all its subdomains."""
    rule = verdict = F.lit(None).cast("string")
    for h, p, v in sorted(rules, key=lambda r: len(r[0] + r[1])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        rule, verdict = F.when(fits, h + p).otherwise(rule), F.when(fits, v).otherwise(verdict)
    return rule, verdict


FEATURES = ("length", "host_length", "path_length", "depth", "labels", "digit_ratio", "host_digits", "hyphens", "entropy", "host_entropy", "parameters", "fragment", "secure", "vowel_ratio", "longest_label", "suffix_length", "first_label", "first_part", "suffix_blocked", "suffix_seen", "pair_blocked", "pair_seen")


def entropy(s: str) -> float:
    n = len(s)
    return -sum(c / n * math.log2(c / n) for c in Counter(s).values()) if n else 0.0


def _host(url: str) -> str:
    return re.split(r"[/?#]", url.partition("://")[2], maxsplit=1)[0].lower()


def suffixes(url: str | None) -> tuple[str, str]:
    """The last label of the host, and the last two."""
    labels = [x for x in _host(url or "").split(".") if x]
    return ".".join(labels[-1:]), ".".join(labels[-2:])


def lexical(url: str | None) -> list[float]:
    u = url or ""
    rest, host = u.partition("://")[2], _host(u)
    tail = re.sub(r"(?s)^[^/?#]*", "", rest)
    path, query, fragment = (m := re.match(r"(?s)([^?#]*)(\?[^#]*)?(#.*)?", tail)).group(1), m.group(2) or "", m.group(3) or ""
    labels = [x for x in host.split(".") if x]
    letters = sum(c.isalpha() for c in host)
    parts = [p for p in path.split("/") if p]
    return [
        len(u), len(host), len(path), len(parts), len(labels), sum(c.isdigit() for c in u) / max(1, len(u)), sum(c.isdigit() for c in host), host.count("-"), entropy(u), entropy(host),
        (query.count("&") + 1) if len(query) > 1 else 0, float(bool(fragment)), float(u.startswith("https")), sum(c in "aeiou" for c in host) / max(1, letters), max(map(len, labels), default=0), len(labels[-1]) if labels else 0,
        len(labels[0]) if labels else 0, len(parts[0]) if parts else 0,
    ]


@dataclass
class SuffixStats:
    """How many labelled URLs end in a suffix, and how many of them are blocked; bounded by the sample."""

    seen: dict[str, tuple[int, int]]
    share: float

    @classmethod
    def learn(cls, urls: list[str | None], y: np.ndarray) -> SuffixStats:
        seen: dict[str, tuple[int, int]] = {}
        for u, blocked in zip(urls, y, strict=True):
            for s in suffixes(u):
                n, b = seen.get(s, (0, 0))
                seen[s] = n + 1, b + int(blocked)
        return cls(seen, float(y.mean()) if len(y) else 0.0)

    def features(self, url: str | None) -> list[float]:
        """Smoothed share of blocked URLs and logarithm of the count, for both suffixes."""
        out = []
        for s in suffixes(url):
            n, b = self.seen.get(s, (0, 0))
            out += [(b + PRIOR * self.share) / (n + PRIOR), math.log1p(n)]
        return out


@dataclass
class UrlModel:
    forest: Forest
    stats: SuffixStats

    def block_scores(self, urls: list[str | None]) -> np.ndarray:
        return self.forest.score(np.array([lexical(u) + self.stats.features(u) for u in urls], float).reshape(len(urls), len(FEATURES)))


def train(pages: DataFrame, limit: int = SAMPLE, rules=RULES) -> UrlModel:
    """Learn from about ``limit`` URLs that the rules decide, fewer than twice as many, chosen by hash."""
    host, path = split_url(F.col("url"))
    _, verdict = rule_of(host, path, rules)
    known = pages.select("url", (verdict == "block").cast("int").alias("_y")).where("_y is not null")
    rows = sorted(hashed_share(known, F.col("url"), limit).distinct().limit(2 * limit).collect())
    urls, y = [r["url"] for r in rows], np.array([r["_y"] for r in rows], float)
    # The statistics of a row come from the other parts of the sample, so that they don't hold its own label.
    part = np.arange(len(rows)) % PARTS
    others = [SuffixStats.learn([u for u, k in zip(urls, part, strict=True) if k != p], y[part != p]) for p in range(PARTS)]
    x = np.array([lexical(u) + others[k].features(u) for u, k in zip(urls, part, strict=True)], float).reshape(len(rows), len(FEATURES))
    x[:, -3::2] = np.log1p(np.expm1(x[:, -3::2]) * PARTS / (PARTS - 1))  # counts as in the whole sample
    return UrlModel(fit_forest(x, y), SuffixStats.learn(urls, y))


def judge(pages: DataFrame, model: UrlModel | None = None, rules=RULES) -> DataFrame:
    """Return page_id, host, path, rule, verdict, score for every row of ``pages(page_id, url)``.

    A null URL or one without ``://`` has an empty host and path and no rule; the model judges it.
    Without any labelled URL the model allows all. Rows are independent; repeated ids pass through, an
    empty table gives an empty result, and other columns are ignored whatever their names."""
    model = model or train(pages, rules=rules)
    host, path = split_url(F.col("url"))
    rule, verdict = rule_of(F.col("host"), F.col("path"), rules)
    known = pages.select("page_id", "url", host.alias("host"), path.alias("path")).select("*", rule.alias("rule"), verdict.alias("_verdict"))

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            s = model.block_scores(b.column("url").to_pylist())
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(s, pa.float64())], names=[*b.schema.names, "score"])

    kind = dict(known.dtypes)["page_id"]
    out = known.mapInArrow(score, f"page_id {kind}, url string, host string, path string, rule string, _verdict string, score double")
    judged = F.coalesce("_verdict", F.when(F.col("score") >= BLOCK_AT, "block").otherwise("allow"))
    return out.select("page_id", "host", "path", "rule", judged.alias("verdict"), "score")
