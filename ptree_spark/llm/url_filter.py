"""URL filter: host and path rules first, gradient-boosted trees on lexical features for the rest.

The trees are trained on at most `labelled` labelled URLs (those of least hash). Where no labels are given, a keyword stand-in labels
them: a host is bad if it contains a stated term or has a stated word between its dots and hyphens (gambling, adult, advertising, tracking
and other junk), every other host counts as clean, so a bad host that none of them names is taught as clean. The features do not contain
those terms but only shapes: lengths, depth, digit ratio, entropy, parameter counts, hyphens, and how often the host's last labels are
bad among the labelled (smoothed).

Nulls: a null url, or one without `://`, has an empty host and path, fits no rule and is judged by its features. Repeated rows get equal
verdicts. Without labels of both kinds the trees allow everything.
"""

from __future__ import annotations

import math
from collections import Counter

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ptree_spark.llm.rows import whole_id
from ptree_spark.llm.sampling import least_hashed
from ptree_spark.shipping import materialise, ship

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Host terms that label a URL bad.
BAD_TERMS = ("casino", "pills", "spam", "viagra", "lottery", "payday", "xxx", "warez", "jackpot", "free-money")
#: Words that label a URL bad where they stand alone between the dots, hyphens and digits of its host.
BAD_WORDS = (
    "bet", "bets", "betting", "bingo", "bookmaker", "gamble", "gambling", "poker", "roulette", "slots", "adult", "adults", "escort", "nude", "porn", "porno", "sex", "ad", "ads", "adserv", "adserver", "adtrack",
    "adtracker", "advert", "adverts", "banner", "banners", "beacon", "clicktrack", "doubleclick", "popup", "popups", "telemetry", "track", "tracker", "trackers", "tracking",
)
#: The query's rules, (host, path prefix, verdict).
RULES = [("com", "/en/", "block"), ("example.com", "/en/7", "allow"), ("net", "/de/", "allow"), ("example.net", "/de/8", "block"), ("org", "/es/", "block")]


def host_and_path(url: Column) -> tuple[Column, Column]:
    rest = F.when(url.contains("://"), F.expr("substring(url, instr(url, '://') + 3)")).otherwise(F.lit(""))
    host = F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), UPPER, LOWER)
    return host, F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def keyword_labels(host: Column) -> Column:
    """1 if the host has a bad term or word, else 0: a stand-in for labels, as the tables have none."""
    bad = host.rlike(f"(?<![a-z])(?:{'|'.join(BAD_WORDS)})(?![a-z])")
    for t in BAD_TERMS:
        bad = bad | host.contains(t)
    return bad.cast("int")


def rule_of(host: Column, path: Column, rules: list[tuple[str, str, str]]) -> Column:
    """struct(rule, verdict) of the longest rule that fits, or null."""
    out = F.lit(None).cast("struct<rule:string,verdict:string>")
    for h, p, v in sorted(rules, key=lambda r: len(r[0] + r[1])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        out = F.when(fits, F.struct(F.lit(h + p).alias("rule"), F.lit(v).alias("verdict"))).otherwise(out)
    return out


NAMES = ("length", "host_length", "path_length", "depth", "labels", "digit_ratio", "host_digits", "entropy", "host_entropy", "parameters", "fragment", "hyphens", "host_hyphens", "longest_label", "vowel_ratio", "suffix_rate", "domain_rate")


def _entropy(s: str) -> float:
    n = len(s)
    return -sum(c / n * math.log2(c / n) for c in Counter(s).values()) if n else 0.0


def features(urls: list[str], hosts: list[str], paths: list[str], rates: dict[str, float], base: float) -> np.ndarray:
    out = np.empty((len(urls), len(NAMES)))
    for i, (u, h, p) in enumerate(zip(urls, hosts, paths)):
        query = u.partition("?")[2].partition("#")[0]
        labels = h.split(".")
        out[i] = (
            len(u), len(h), len(p), sum(1 for x in p.split("/") if x), len(labels), sum(c.isdigit() for c in u) / max(1, len(u)), sum(c.isdigit() for c in h), _entropy(u), _entropy(h),
            sum(1 for x in query.split("&") if x), "#" in u, u.count("-"), h.count("-"), max(map(len, labels)), sum(c in "aeiou" for c in h) / max(1, len(h)),
            rates.get(labels[-1], base), rates.get(".".join(labels[-2:]), base),
        )
    return out


def suffix_rates(hosts: list[str], bad: np.ndarray, prior: float = 20.0) -> tuple[dict[str, float], float]:
    base = float(bad.mean())
    n, k = Counter(), Counter()
    for h, b in zip(hosts, bad.tolist()):
        for s in {h.rpartition(".")[2], ".".join(h.split(".")[-2:])}:
            n[s] += 1
            k[s] += b
    return {s: (k[s] + prior * base) / (c + prior) for s, c in n.items()}, base


class Trees:
    """Boosted regression trees of fixed depth for the logistic loss, on binned features."""

    def __init__(self, rounds: int = 40, depth: int = 3, rate: float = 0.2, bins: int = 32, penalty: float = 1.0):
        self.rounds, self.depth, self.rate, self.bins, self.penalty = rounds, depth, rate, bins, penalty

    def fit(self, x: np.ndarray, y: np.ndarray) -> Trees:
        self.edges = [np.unique(np.quantile(c, np.linspace(0, 1, self.bins + 1)[1:-1])) for c in x.T]
        b = self._bin(x)
        mean = np.clip(y.mean(), 1e-6, 1 - 1e-6)
        self.start = float(np.log(mean / (1 - mean)))
        score = np.full(len(y), self.start)
        self.trees = []
        for _ in range(self.rounds):
            p = 1 / (1 + np.exp(-score))
            tree, leaf = self._grow(b, p - y, np.maximum(p * (1 - p), 1e-9))
            self.trees.append(tree)
            score += self.rate * tree[1][leaf]
        return self

    def _bin(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, c, side="left") for e, c in zip(self.edges, x.T)], 1)

    def _grow(self, b: np.ndarray, g: np.ndarray, h: np.ndarray):
        """A tree is its splits by level (feature and bin of each node) and the values of its leaves."""
        node, splits = np.zeros(len(g), np.int64), []
        for level in range(self.depth):
            n = 1 << level
            best = [(0.0, 0, self.bins)] * n
            for f in range(b.shape[1]):
                at = node * self.bins + b[:, f]
                gs = np.cumsum(np.bincount(at, g, n * self.bins).reshape(n, -1), 1)
                hs = np.cumsum(np.bincount(at, h, n * self.bins).reshape(n, -1), 1)
                gain = gs**2 / (hs + self.penalty) + (gs[:, -1:] - gs) ** 2 / (hs[:, -1:] - hs + self.penalty) - gs[:, -1:] ** 2 / (hs[:, -1:] + self.penalty)
                for k, c in enumerate(gain.argmax(1).tolist()):
                    if gain[k, c] > best[k][0] + 1e-9:
                        best[k] = (float(gain[k, c]), f, c)
            f, c = np.array([x[1] for x in best]), np.array([x[2] for x in best])
            splits.append((f, c))
            node = 2 * node + (b[np.arange(len(b)), f[node]] > c[node])
        n = 1 << self.depth
        return (splits, -np.bincount(node, g, n) / (np.bincount(node, h, n) + self.penalty)), node

    def predict(self, x: np.ndarray) -> np.ndarray:
        b, score, rows = self._bin(x), np.full(len(x), self.start), np.arange(len(x))
        for splits, value in self.trees:
            node = np.zeros(len(x), np.int64)
            for f, c in splits:
                node = 2 * node + (b[rows, f[node]] > c[node])
            score += self.rate * value[node]
        return 1 / (1 + np.exp(-score))


def _judge(trees: Trees | None, rates: dict[str, float], base: float):
    def go(batches):
        for b in batches:
            p = b.select(["url", "host", "path"]).to_pandas()
            score = trees.predict(features([u or "" for u in p["url"]], list(p["host"]), list(p["path"]), rates, base)) if trees and len(p) else np.zeros(len(p))
            yield pa.record_batch({c: b.column(c) for c in ("page_id", "host", "path", "rule", "by_rule")} | {"score": pa.array(score)})

    return go


def filter_urls(pages: DataFrame, *, id_col: str = "page_id", url_col: str = "url", labels: DataFrame | None = None, rules: list[tuple[str, str, str]] = RULES, labelled: int = 20_000, cut: float = 0.5) -> DataFrame:
    """One row per input row: id, host, path, rule, verdict, score. labels: url and bad (0 or 1)."""
    ship(pages.sparkSession)
    own = pages.select(whole_id(pages, id_col).alias("page_id"), F.col(url_col).cast("string").alias("url"))
    host, path = host_and_path(F.col("url"))
    own = own.withColumn("host", F.coalesce(host, F.lit(""))).withColumn("path", F.coalesce(path, F.lit("")))
    if labels is None:
        known = own.where("host <> ''").withColumn("bad", keyword_labels(F.col("host")))
    else:
        known = own.join(labels.select(F.col("url").alias("lu"), F.col("bad").cast("int").alias("bad")).dropna(), F.col("url") == F.col("lu"))
    known = materialise(least_hashed(known.select("url", "host", "path", "bad"), labelled, "url"), "labelled-urls").toPandas()
    trees, rates, base = None, {}, 0.0
    if known["bad"].nunique() == 2:
        y = known["bad"].to_numpy(float)
        half = np.arange(len(y)) % 2 == 0  # suffix statistics from one half, trees from the other, so neither sees its own labels
        rates, base = suffix_rates(list(known["host"][half]), y[half])
        rest: pd.DataFrame = known[~half]
        if rest["bad"].nunique() == 2:
            trees = Trees().fit(features(list(rest["url"]), list(rest["host"]), list(rest["path"]), rates, base), y[~half])
    rule = rule_of(F.col("host"), F.col("path"), rules)
    own = own.withColumn("r", rule).select("page_id", "url", "host", "path", F.col("r.rule").alias("rule"), F.col("r.verdict").alias("by_rule"))
    out = own.mapInArrow(_judge(trees, rates, base), "page_id long, host string, path string, rule string, by_rule string, score double")
    verdict = F.coalesce("by_rule", F.when(F.col("score") >= cut, "block").otherwise("allow"))
    return out.select(F.col("page_id").alias(id_col), "host", "path", "rule", verdict.alias("verdict"), "score")


def op6_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return filter_urls(spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url"))
