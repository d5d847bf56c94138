"""URL filters: allow and block rules, and gradient-boosted trees on lexical features for the rest.

The trees are trained from labelled URLs. Where none are given, a URL is labelled block if its host holds a word of ``BLOCK_WORDS`` between
dots or hyphens and allow otherwise; the rules label nothing. At most ``SAMPLE_ROWS`` URLs of at most ``MAX_URL`` characters are used, those of the smallest
hashes. Features: lengths, depth, digit ratio, entropy, parameter counts, and statistics of host suffixes and path words. In training these
statistics are taken out of fold, by host: those of a URL come from URLs of other hosts only.

A rule names a host and a path; it fits that host and all its subdomains if the URL's path starts with the rule's
path; the rule of the longest text wins.

Defined cases: a null URL or one without ``://`` has an empty host and path, no rule, and is judged by the model on empty
features; without training rows, or with one class, the model gives the share of that class; repeated rows are judged alike.
"""

from __future__ import annotations

import math
import re
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphsum.functions.sampling import smallest_by_hash
from graphsum.functions.text import ascii_lower
from graphsum.sources.shared import Shared

#: The rules (host/path) of the registered query.
RULES = {"net/": "block", "example.net/en/": "allow", "example.com/de/": "block", "org/fr/": "allow"}
#: Words of host names that sell or track.
BLOCK_WORDS = "adult ads advert banner bets betting bonus casino cheap click clicks coupon crypto escort farm free gambling jackpot loan loans lottery pharma pills poker popup porn promo replica slots spam spyware tracker track viagra warez win winner xxx".split()
SAMPLE_ROWS = 20_000
MAX_URL = 4_096
FOLDS = 5
TREES, DEPTH, RATE, BINS, LEAF = 60, 3, 0.2, 32, 5
PRIOR = 10.0
MAX_TOKENS = 4_096


def host_and_path(url: Column) -> tuple[Column, Column]:
    rest = F.when(F.instr(url, "://") > 0, F.expr("substring(_url, instr(_url, '://') + 3)")).otherwise("")
    host = F.regexp_extract(rest, r"(?s)^([^/?#]*)", 1)
    path = F.regexp_extract(rest, r"(?s)^[^/?#]*([^?#]*)", 1)
    return F.coalesce(ascii_lower(host), F.lit("")), F.coalesce(path, F.lit(""))


def rule_of(host: Column, path: Column, rules: dict[str, str]) -> Column:
    out = F.lit(None).cast("string")
    for rule in sorted(rules, key=lambda r: (len(r), r)):
        name, slash, rest = rule.partition("/")
        fits = ((host == name) | host.endswith("." + name)) & path.startswith(slash + rest)
        out = F.when(fits, F.lit(rule)).otherwise(out)
    return out


def parsed(pages: DataFrame, rules: dict[str, str]) -> DataFrame:
    """``page_id, url, host, path, rule``."""
    rows = pages.select("page_id", "url").withColumn("_url", F.col("url"))
    host, path = host_and_path(F.col("_url"))
    rows = rows.withColumn("host", host).withColumn("path", path).drop("_url")
    return rows.withColumn("rule", rule_of(F.col("host"), F.col("path"), rules))


def entropy(s: str) -> float:
    n = len(s)
    return -sum(c / n * math.log2(c / n) for c in Counter(s).values()) if n else 0.0


_WORDS = re.compile(r"[a-z]+").findall


def tokens(host: str, path: str) -> list[str]:
    labels = host.split(".")
    out = ["s:" + ".".join(labels[-i:]) for i in (1, 2) if len(labels) >= i and host]
    return out + ["p:" + w for w in _WORDS(path.lower())[:2]]


class Features:
    """Lexical features; ``stats`` holds smoothed log-odds of host suffixes and path words, of bounded number."""

    def __init__(self, stats: dict[str, float]):
        self.stats = stats

    @classmethod
    def learn(cls, rows: list[tuple[str, str, str]], y: np.ndarray) -> Features:
        pos, all_ = Counter(), Counter()
        for (_, host, path), t in zip(rows, y, strict=True):
            for x in tokens(host, path):
                all_[x] += 1
                pos[x] += int(t)
        base = (y.sum() + 1) / (len(y) + 2)
        odds = lambda p: math.log(p / (1 - p))
        keep = sorted(all_, key=lambda x: (-all_[x], x))[:MAX_TOKENS]
        return cls({x: odds((pos[x] + PRIOR * base) / (all_[x] + PRIOR)) - odds(base) for x in keep})

    def __call__(self, url: str | None, host: str, path: str) -> list[float]:
        u = url or ""
        query = u.partition("?")[2].partition("#")[0]
        found = [self.stats.get(x, 0.0) for x in tokens(host, path)]
        suffix = [self.stats.get(x, 0.0) for x in tokens(host, "")]
        return [
            len(u), len(host), len(path), len(query), host.count("."), path.count("/"), query.count("&") + bool(query),
            sum(c.isdigit() for c in u) / max(1, len(u)), sum(c.isdigit() for c in path), host.count("-"), path.count("-") + path.count("_"),
            max(map(len, host.split("."))), sum(c.isdigit() for c in host),
            entropy(u), entropy(host), entropy(path), float(u.startswith("https")), float("#" in u), float("." in path.rpartition("/")[2]),
            sum(suffix), max(suffix, default=0.0), sum(found) - sum(suffix), len(path.rpartition("/")[2]),
        ]


class BoostedTrees:
    """Histogram gradient boosting with the logistic loss and Newton leaves; depth-wise trees as flat arrays."""

    def __init__(self, edges: list[np.ndarray], base: float):
        self.edges, self.base, self.trees = edges, base, []

    def _binned(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, j], "right") for j, e in enumerate(self.edges)], 1)

    def margin(self, x: np.ndarray) -> np.ndarray:
        b, out = self._binned(x), np.full(len(x), self.base)
        rows = np.arange(len(x))
        for feature, cut, value in self.trees:
            at = np.zeros(len(x), np.int64)
            for _ in range(DEPTH):
                at = 2 * at + 1 + (b[rows, feature[at]] > cut[at])
            out += value[at - (2**DEPTH - 1)]
        return out

    @classmethod
    def fit(cls, x: np.ndarray, y: np.ndarray, trees: int = TREES, rate: float = RATE) -> BoostedTrees:
        p0 = min(max(y.mean(), 1e-3), 1 - 1e-3) if len(y) else 0.5
        edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, BINS + 1)[1:-1])) if len(x) else np.empty(0) for j in range(x.shape[1])]
        m = cls(edges, float(np.log(p0 / (1 - p0))))
        if len(set(y.tolist())) < 2:
            return m
        b, f = m._binned(x), np.full(len(y), m.base)
        for _ in range(trees):
            p = 1 / (1 + np.exp(-f))
            g, h = y - p, p * (1 - p)
            feature, cut, node = np.zeros(2**DEPTH - 1, np.int64), np.full(2**DEPTH - 1, BINS + 1), np.zeros(len(y), np.int64)
            for _level in range(DEPTH):
                for k in np.unique(node):
                    r = np.flatnonzero(node == k)
                    gs, hs, best = g[r].sum(), h[r].sum(), 1e-9
                    for j in range(x.shape[1]):
                        cg = np.bincount(b[r, j], g[r], BINS + 1).cumsum()[:-1]
                        ch = np.bincount(b[r, j], h[r], BINS + 1).cumsum()[:-1]
                        cn = np.bincount(b[r, j], minlength=BINS + 1).cumsum()[:-1]
                        gain = np.where((cn >= LEAF) & (len(r) - cn >= LEAF), cg**2 / (ch + 1) + (gs - cg) ** 2 / (hs - ch + 1) - gs**2 / (hs + 1), 0.0)
                        c = int(gain.argmax())
                        if gain[c] > best:
                            best, feature[k], cut[k] = gain[c], j, c
                node = 2 * node + 1 + (b[np.arange(len(y)), feature[node]] > cut[node])
            leaf = node - (2**DEPTH - 1)
            value = rate * np.bincount(leaf, g, 2**DEPTH) / (np.bincount(leaf, h, 2**DEPTH) + 1)
            m.trees.append((feature, cut, value))
            f += value[leaf]
        return m


def word_labels(host: Column) -> Column:
    return F.when(host.rlike(r"(^|[.-])(" + "|".join(BLOCK_WORDS) + r")([.-]|$)"), "block").otherwise("allow")


def fit(rows: DataFrame, labelled: DataFrame | None = None, sample_rows: int = SAMPLE_ROWS) -> tuple[Features, BoostedTrees]:
    """``rows`` as of ``parsed``; ``labelled`` (url, verdict) replaces the labels that the words give. The target is block."""
    if labelled is None:
        train = rows.withColumn("verdict", word_labels(F.col("host"))).where("host <> ''")
    else:
        named = labelled.select("url", "verdict").distinct()
        train = parsed(named.select("url").distinct().withColumn("page_id", F.lit(None).cast("long")), {}).join(named, "url")
    train = train.where(F.col("verdict").isin("allow", "block") & (F.length("url") <= MAX_URL)).select("url", "host", "path", "verdict")
    few = smallest_by_hash(train, ["url", "verdict"], sample_rows).collect()
    y = np.array([r["verdict"] == "block" for r in few], np.float64)
    triples = [(r["url"], r["host"], r["path"]) for r in few]
    features = Features.learn(triples, y)
    fold = np.array([zlib.crc32(h.encode("utf-8", "surrogatepass")) % FOLDS for _, h, _ in triples])
    x = np.zeros((len(triples), len(features(None, "", ""))))
    for k in range(FOLDS):
        mine, others = np.flatnonzero(fold == k), np.flatnonzero(fold != k)
        other_hosts = Features.learn([triples[i] for i in others], y[others])
        for i in mine:
            x[i] = other_hosts(*triples[i])
    return features, BoostedTrees.fit(x, y)


def _judge(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        features, trees = shared.value
        for batch in batches:
            u, h, p = (batch.column(i).to_pylist() for i in (1, 2, 3))
            if not u:
                continue
            s = 1 / (1 + np.exp(-trees.margin(np.array([features(*t) for t in zip(u, h, p, strict=True)], np.float64))))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), batch.column(3), batch.column(4), pa.array(s, pa.float64())], ["page_id", "host", "path", "rule", "block_score"])

    return run


def judge(pages: DataFrame, rules: dict[str, str] | None = None, labelled: DataFrame | None = None, threshold: float = 0.5) -> DataFrame:
    """Per row of ``pages`` (page_id, url): ``page_id, host, path, rule, verdict, block_score``."""
    rules = RULES if rules is None else rules
    rows = parsed(pages, rules)
    shared = Shared(pages.sparkSession, fit(rows, labelled))
    kind = dict(rows.dtypes)["page_id"]
    scored = rows.select("page_id", "url", "host", "path", "rule").mapInArrow(_judge(shared), f"page_id {kind}, host string, path string, rule string, block_score double")
    verdict = F.when(F.col("block_score") >= threshold, "block").otherwise("allow")
    for rule, v in rules.items():
        verdict = F.when(F.col("rule") == rule, v).otherwise(verdict)
    return scored.select("page_id", "host", "path", "rule", verdict.alias("verdict"), "block_score")
