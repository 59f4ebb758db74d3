"""URL filtering: host and path rules, and gradient-boosted trees on lexical features where no rule fits.

The trees are trained from labelled URLs: without labels of their own, those on which a rule has decided. Shares of blocked
URLs by host suffix and by first path segment are features; a labelled URL takes them from hosts of other folds, and of some
URLs the suffix is hidden, so that the trees also learn to judge suffixes that have no label. A last fold of hosts takes no
part in the trees and sets the threshold of the verdict. Host, path and rule are built-in expressions; features and trees run
on Arrow batches.

Defined results: a null url or one without ``://`` has an empty host and path, fits no rule and is judged by the trees;
without any labelled URL, or with one class only, the trees' verdict is that class, ``allow`` if there is none; rows are
returned one for one; other columns are ignored.
"""

from __future__ import annotations

import math
import re
import zlib
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: (host, path, verdict)
RULES = (("com", "/", "allow"), ("example.com", "/en/", "block"), ("www.example.com", "/en/", "allow"), ("net", "/es/", "block"), ("net", "/fr/", "block"))
#: At most so many rules are compiled into one expression.
MAX_RULES = 500
#: The trees are fitted on at most so many labelled URLs, those of the smallest hash.
SAMPLE_URLS = 20_000
TREES, DEPTH, RATE, BINS, LEAF = 40, 4, 0.2, 32, 10
#: Numbers that describe a URL.
FEATURES = 18
#: Folds of hosts, of which one sets the threshold; one labelled URL in so many has its suffix hidden; weight of the prior in a share.
FOLDS, HIDDEN, PRIOR_WEIGHT = 4, 3, 10


def split_url(df: DataFrame, url: str = "url") -> DataFrame:
    """Adds host and path."""
    at = F.locate("://", F.col(url))
    rest = F.when(at > 0, F.substring(F.col(url), at + 3, F.length(url))).otherwise("")
    host = F.regexp_extract(rest, r"^[^/?#]*", 0)
    tail = F.substring(rest, F.length(host) + 1, F.length(rest))
    ascii_upper, ascii_lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    return df.withColumns({"host": F.coalesce(F.translate(host, ascii_upper, ascii_lower), F.lit("")), "path": F.coalesce(F.regexp_extract(tail, r"^[^?#]*", 0), F.lit(""))})


def fitting_rule(rules=RULES) -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule that fits columns host and path; null if none does."""
    if len(rules) > MAX_RULES:
        raise ValueError(f"more than {MAX_RULES} rules")
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for host, path, decision in sorted(rules, key=lambda r: (len(r[0] + r[1]), r)):
        fits = ((F.col("host") == host) | F.col("host").endswith("." + host)) & F.col("path").startswith(path)
        rule, verdict = F.when(fits, host + path).otherwise(rule), F.when(fits, decision).otherwise(verdict)
    return rule, verdict


def _entropy(s: str) -> float:
    if not s:
        return 0.0
    n = np.bincount(np.frombuffer(s.encode(), dtype=np.uint8))
    p = n[n > 0] / n.sum()
    return float(-(p * np.log2(p)).sum())


def suffix_of(host: str) -> str:
    return host.rsplit(".", 1)[-1]


def segment_of(path: str) -> str:
    """The first path segment, digits as one 0 each run."""
    return re.sub("[0-9]+", "0", path[1:].split("/", 1)[0])


def hash_of(text: str) -> int:
    return zlib.crc32(text.encode())


class Shares:
    """Share of blocked among labelled URLs by suffix and by first path segment, drawn towards the share of all."""

    def __init__(self, rows: list[tuple[str, str, float]]):
        self.prior = sum(y for _, _, y in rows) / len(rows) if rows else 0.0
        self.of: list[dict[str, tuple[float, float]]] = [{}, {}]
        for host, path, y in rows:
            for seen, key in zip(self.of, (suffix_of(host), segment_of(path)), strict=True):
                b, n = seen.get(key, (0.0, 0.0))
                seen[key] = (b + y, n + 1)

    def _share(self, which: int, key: str) -> tuple[float, float]:
        b, n = self.of[which].get(key, (0.0, 0.0))
        return (b + PRIOR_WEIGHT * self.prior) / (n + PRIOR_WEIGHT), float(n > 0)

    def row(self, host: str, path: str, hidden: bool = False) -> list[float]:
        suffix, seen = (self.prior, 0.0) if hidden else self._share(0, suffix_of(host))
        return [suffix, seen, self._share(1, segment_of(path))[0]]


def features(url: str | None, host: str, path: str, shares: list[float]) -> list[float]:
    """Length, depth, digit ratio, entropy, parameter counts and suffix statistics of one URL."""
    url = url or ""
    query = url.split("?", 1)[1].split("#", 1)[0] if "?" in url else ""
    parts = [p for p in path.split("/") if p]
    return [
        len(url),
        len(host),
        len(path),
        len(parts),
        host.count("."),
        host.count("-"),
        sum(c.isdigit() for c in url) / max(1, len(url)),
        sum(c.isdigit() for c in host) / max(1, len(host)),
        _entropy(url),
        _entropy(host),
        float(len([p for p in query.split("&") if p])),
        float("#" in url),
        float(url.startswith("https:")),
        max(map(len, parts), default=0),
        len(parts[0]) if parts else 0,
        *shares,
    ]


@dataclass
class Boosted:
    """Trees of logistic loss over binned features. A tree is (feature, bin, value) arrays over a full binary heap."""

    edges: list = field(default_factory=list)
    trees: list = field(default_factory=list)
    base: float = 0.0

    def fit(self, x: np.ndarray, y: np.ndarray) -> Boosted:
        rate = y.mean() if len(y) else 0.0
        self.base = math.log(rate / (1 - rate)) if 0 < rate < 1 else math.copysign(20.0, rate - 0.5)
        if not 0 < rate < 1:
            return self
        self.edges = [np.unique(np.quantile(c, np.linspace(0, 1, BINS + 1)[1:-1])) for c in x.T]
        binned, raw = self.binned(x), np.full(len(y), self.base)
        for _ in range(TREES):
            p = 1 / (1 + np.exp(-raw))
            tree = self._grow(binned, p - y, p * (1 - p))
            self.trees.append(tree)
            raw += self._value(tree, binned)
        return self

    def binned(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, c, side="left") for e, c in zip(self.edges, x.T, strict=True)], axis=1)

    def _grow(self, b: np.ndarray, g: np.ndarray, h: np.ndarray):
        size = 2 ** (DEPTH + 1) - 1
        feature, cut, value = np.full(size, -1), np.zeros(size, dtype=int), np.zeros(size)
        rows = {0: np.arange(len(g))}
        for node in range(size):
            if (r := rows.pop(node, None)) is None:
                continue
            gs, hs = g[r].sum(), h[r].sum()
            value[node] = -RATE * gs / (hs + 1.0)
            if node >= size // 2 or len(r) < 2 * LEAF:
                continue
            best = (1e-6, -1, 0)
            for f in range(b.shape[1]):
                gl, hl = (np.cumsum(np.bincount(b[r, f], weights=w[r], minlength=BINS)) for w in (g, h))
                nl = np.cumsum(np.bincount(b[r, f], minlength=BINS))
                gain = gl**2 / (hl + 1) + (gs - gl) ** 2 / (hs - hl + 1) - gs**2 / (hs + 1)
                gain[(nl < LEAF) | (len(r) - nl < LEAF)] = -1
                if gain[k := int(gain.argmax())] > best[0]:
                    best = (float(gain[k]), f, k)
            if best[1] >= 0:
                feature[node], cut[node] = best[1:]
                left = b[r, best[1]] <= best[2]
                rows[2 * node + 1], rows[2 * node + 2] = r[left], r[~left]
        return feature, cut, value

    def _value(self, tree, b: np.ndarray) -> np.ndarray:
        feature, cut, value = tree
        node = np.zeros(len(b), dtype=int)
        for _ in range(DEPTH):
            f = feature[node]
            inner = f >= 0
            right = b[np.arange(len(b)), np.maximum(f, 0)] > cut[node]
            node = np.where(inner, 2 * node + 1 + right, node)
        return value[node]

    def predict(self, x: np.ndarray) -> np.ndarray:
        """Probability of block."""
        raw = np.full(len(x), self.base)
        if self.trees and len(x):
            b = self.binned(x)
            for tree in self.trees:
                raw += self._value(tree, b)
        return 1 / (1 + np.exp(-np.clip(raw, -50, 50)))


@dataclass
class UrlModel:
    trees: Boosted
    shares: Shares
    threshold: float = 0.5

    def scores(self, urls, hosts, paths) -> np.ndarray:
        rows = [features(u, h, p, self.shares.row(h, p)) for u, h, p in zip(urls, hosts, paths, strict=True)]
        return self.trees.predict(np.array(rows, dtype=float).reshape(len(rows), FEATURES))


def _threshold(p: np.ndarray, y: np.ndarray) -> float:
    """The cut of the highest mean of both classes' accuracies; 0.5 where a class is missing."""
    if not 0 < y.sum() < len(y):
        return 0.5
    cuts = np.unique(np.concatenate(([0.5], p)))
    right = [((p >= c)[y == 1].mean() + (p < c)[y == 0].mean(), -abs(c - 0.5)) for c in cuts]
    return float(cuts[max(range(len(cuts)), key=right.__getitem__)])


def fit(rows: list[tuple[str | None, str, str, float]]) -> UrlModel:
    """From (url, host, path, 1 for block)."""
    fold = [hash_of(h) % FOLDS for _, h, _, _ in rows]
    fitted = [i for i in range(len(rows)) if fold[i]] or list(range(len(rows)))
    if len({rows[i][3] for i in fitted}) < 2:
        fitted = list(range(len(rows)))
    by_fold = {f: Shares([rows[i][1:] for i in fitted if fold[i] != f]) for f in {fold[i] for i in fitted}}
    x = [features(*rows[i][:3], by_fold[fold[i]].row(rows[i][1], rows[i][2], hash_of(f"hide {rows[i][0]}") % HIDDEN == 0)) for i in fitted]
    y = np.array([rows[i][3] for i in fitted], dtype=float)
    model = UrlModel(Boosted().fit(np.array(x, dtype=float).reshape(len(x), FEATURES), y), Shares([rows[i][1:] for i in fitted]))
    if rest := sorted(set(range(len(rows))) - set(fitted)):
        model.threshold = _threshold(model.scores(*zip(*[rows[i][:3] for i in rest], strict=True)), np.array([rows[i][3] for i in rest]))
    return model


def train(labelled: DataFrame, limit: int = SAMPLE_URLS) -> UrlModel:
    """From rows (url, host, path, verdict)."""
    labelled = labelled.select("url", "host", "path", "verdict")
    share = 1.2 * limit / max(1, labelled.count())
    if share < 1:  # few rows before any sort
        labelled = labelled.filter(F.pmod(F.xxhash64(F.lit("sample"), "url"), F.lit(1 << 30)) < int(share * (1 << 30)))
    rows = labelled.orderBy(F.xxhash64("url"), "url").limit(limit).collect()
    return fit([(r.url, r.host, r.path, float(r.verdict == "block")) for r in rows])


def judge(spark: SparkSession, pages: DataFrame, rules=RULES) -> DataFrame:
    """page_id, host, path, rule, verdict, and the trees' probability of block (null where a rule decided)."""
    rule, verdict = fitting_rule(rules)
    known = split_url(pages.select("page_id", "url")).withColumns({"rule": rule, "ruled": verdict})
    model = spark.sparkContext.broadcast(train(known.filter("ruled is not null").select("url", "host", "path", F.col("ruled").alias("verdict"))))

    def run(batches):
        for batch in batches:
            ruled = batch.column("ruled").to_pylist()
            open_ = [i for i, r in enumerate(ruled) if r is None]
            part = batch.take(pa.array(open_, pa.int64()))
            scores = model.value.scores(*(part.column(c).to_pylist() for c in ("url", "host", "path"))) if open_ else []
            p = [None] * len(ruled)
            for i, s in zip(open_, scores, strict=True):
                p[i], ruled[i] = float(s), "block" if s >= model.value.threshold else "allow"
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("page_id", "host", "path", "rule")), pa.array(ruled, pa.string()), pa.array(p, pa.float64())], names=["page_id", "host", "path", "rule", "verdict", "p_block"])

    return known.mapInArrow(run, "page_id long, host string, path string, rule string, verdict string, p_block double")
