"""URL filters: longest-match rules, and gradient-boosted trees on lexical features for what no rule decides."""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import table, tidied, written

#: The rules of the query, as (host, path prefix, verdict).
RULES = (("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow"))
#: Labelled URLs that the trees are fitted on, at most about so many; suffixes that are a group of their own, groups that share the others; cuts of a suffix with very many pages.
FIT_ROWS = 20_000
OWN_GROUPS, OTHER_GROUPS, SALTS = 8, 2, 16
FEATURES = (
    "length", "host length", "host labels", "depth", "path length", "digit ratio", "host digits", "entropy", "host entropy",
    "parameters", "hyphens", "longest label", "suffix share", "suffix mean length",
)
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_of(url: Column) -> Column:
    at = F.instr(url, "://")
    rest = F.substring(url, at + 3, F.length(url))
    return F.when(url.isNotNull() & (at > 0), F.translate(F.regexp_extract(rest, r"^[^/?#]*", 0), _UPPER, _LOWER)).otherwise("")


def path_of(url: Column) -> Column:
    at = F.instr(url, "://")
    rest = F.substring(url, at + 3, F.length(url))
    tail = F.substring(rest, F.length(F.regexp_extract(rest, r"^[^/?#]*", 0)) + 1, F.length(url))
    return F.when(url.isNotNull() & (at > 0), F.regexp_extract(tail, r"^[^?#]*", 0)).otherwise("")


def rule_of(host: Column, path: Column, rules: Sequence[tuple[str, str, str]]) -> tuple[Column, Column]:
    """The longest rule that fits, and its verdict; nulls if none does."""
    rule = verdict = F.lit(None).cast("string")
    for h, p, v in sorted(rules, key=lambda r: (len(r[0]) + len(r[1]), r)):  # a longer rule wraps the shorter ones
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        rule = F.when(fits, F.lit(h + p)).otherwise(rule)
        verdict = F.when(fits, F.lit(v)).otherwise(verdict)
    return rule, verdict


def _entropy(s: str) -> float:
    n = len(s)
    return -sum(c / n * math.log2(c / n) for c in Counter(s).values()) if n else 0.0


def features(urls, hosts, paths, share, mean_length) -> np.ndarray:
    out = np.zeros((len(urls), len(FEATURES)))
    for i, (u, h, p) in enumerate(zip(urls, hosts, paths, strict=True)):
        u = u or ""
        digits = sum(map(str.isdigit, u))
        query = u.partition("?")[2].partition("#")[0]
        labels = h.split(".")
        out[i, :12] = (
            len(u), len(h), len(labels), p.count("/"), len(p), digits / max(1, len(u)), sum(map(str.isdigit, h)), _entropy(u), _entropy(h),
            query.count("&") + 1 if query else 0, h.count("-"), max(map(len, labels)),
        )
    out[:, 12], out[:, 13] = share, mean_length
    return out


class Boosted:
    """Logistic loss, second-order splits over quantile bins, trees grown level by level."""

    def __init__(self, trees: int = 40, depth: int = 4, rate: float = 0.2, bins: int = 32, l2: float = 1.0, least: float = 5.0):
        self.trees, self.depth, self.rate, self.bins, self.l2, self.least = trees, depth, rate, bins, l2, least
        self.start, self.grown = 0.0, []

    def fit(self, x: np.ndarray, y: np.ndarray) -> Boosted:
        rate = float(np.clip(y.mean(), 1e-3, 1 - 1e-3))
        self.start = math.log(rate / (1 - rate))
        if y.min() == y.max():
            return self
        self.cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, self.bins + 1)[1:-1])) for j in range(x.shape[1])]
        binned = np.stack([np.searchsorted(c, x[:, j], side="left") for j, c in enumerate(self.cuts)], axis=1)
        s = np.full(len(y), self.start)
        for _ in range(self.trees):
            p = 1 / (1 + np.exp(-s))
            tree = self._grow(binned, p - y, p * (1 - p))
            self.grown.append(tree)
            s += self._walk(binned, tree)
        return self

    def _grow(self, b, g, h):
        """Nodes as a heap: (feature, bin) to split at, or (-1, value)."""
        nodes = [(-1, 0.0)] * (2 ** (self.depth + 1))
        at = np.ones(len(g), dtype=np.int64)
        for level in range(self.depth + 1):
            for node in range(2**level, 2 ** (level + 1)):
                rows = np.flatnonzero(at == node)
                if not len(rows):
                    continue
                gs, hs = g[rows].sum(), h[rows].sum()
                nodes[node] = (-1, -self.rate * gs / (hs + self.l2))
                if level == self.depth:
                    continue
                best = (1e-6, -1, -1)
                for j in range(b.shape[1]):
                    gl = np.cumsum(np.bincount(b[rows, j], weights=g[rows], minlength=self.bins))[:-1]
                    hl = np.cumsum(np.bincount(b[rows, j], weights=h[rows], minlength=self.bins))[:-1]
                    gain = gl**2 / (hl + self.l2) + (gs - gl) ** 2 / (hs - hl + self.l2) - gs**2 / (hs + self.l2)
                    gain[(hl < self.least / 4) | (hs - hl < self.least / 4)] = 0
                    k = int(np.argmax(gain))
                    if gain[k] > best[0]:
                        best = (gain[k], j, k)
                if best[1] >= 0:
                    nodes[node] = (best[1], best[2])
                    at[rows] = 2 * node + (b[rows, best[1]] > best[2])
        return nodes

    def _walk(self, b, nodes):
        at = np.ones(len(b), dtype=np.int64)
        feature = np.array([n[0] for n in nodes])
        value = np.array([n[1] for n in nodes])
        for _ in range(self.depth):
            f = feature[at]
            inner = f >= 0
            at[inner] = 2 * at[inner] + (b[np.flatnonzero(inner), f[inner]] > value[at[inner]])
        return value[at]

    def probability(self, x: np.ndarray) -> np.ndarray:
        s = np.full(len(x), self.start)
        if self.grown:
            b = np.stack([np.searchsorted(c, x[:, j], side="left") for j, c in enumerate(self.cuts)], axis=1)
            for tree in self.grown:
                s += self._walk(b, tree)
        return 1 / (1 + np.exp(-s))


def _verdicts(shared, keep):
    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = features(*[b.column(c).to_pylist() for c in ("url", "host", "path")], b.column("share").to_numpy(), b.column("mean_length").to_numpy())
            group = b.column("fold").to_numpy()
            p = np.zeros(b.num_rows)
            for g in np.unique(group):
                p[group == g] = shared.value[int(g)].probability(x[group == g])
            yield pa.RecordBatch.from_arrays([*[b.column(c) for c in keep], pa.array(p)], names=[*keep, "p_block"])

    return run


def judge(pages: DataFrame, rules: Sequence[tuple[str, str, str]] = RULES, fit_rows: int = FIT_ROWS) -> DataFrame:
    """page_id, host, path, rule, verdict, p_block for each row of ``pages`` (page_id, url).

    URLs that a rule decides are the labelled ones: their features and verdicts train the trees (on a bounded sample), which judge the others. A rule names
    hosts, so a suffix's own labels would only teach its name: the trees that judge a URL are fitted on the labels of other suffixes. The OWN_GROUPS suffixes
    with most labels are a group each, all others are dealt into OTHER_GROUPS groups, and a group is judged by what the others teach. Suffix
    statistics (share of all pages, mean length of URL) are taken over all rows. Without labelled URLs in other groups everything else is allowed; with
    labels of one kind the trees give that kind's rate. ``p_block`` of a labelled URL is a held-out prediction, too.

    A null url, or one without ``://``, has empty host and path; rows that repeat and null ids are judged like any other. Of rules that fit a URL and are equally long, the one
    whose (host, path) comes last by code points holds. Extra columns of ``pages`` are not read.
    """
    spark = pages.sparkSession
    host, path = host_of(F.col("url")), path_of(F.col("url"))
    rule, verdict = rule_of(F.col("host"), F.col("path"), rules)
    rows = pages.select("page_id", "url", host.alias("host"), path.alias("path")).withColumn("suffix", F.substring_index("host", ".", -1))
    rows = rows.select("*", rule.alias("rule"), verdict.alias("ruled"))
    stats = written(rows.groupBy("suffix").agg(
        F.count("*").alias("n"), F.count("ruled").alias("labelled"), F.avg(F.length(F.coalesce("url", F.lit("")))).alias("mean_length")
    ))
    total = stats.agg(F.sum("n").alias("n"), F.sum("labelled").alias("labelled")).first()
    first = [r["suffix"] for r in stats.where("labelled > 0").orderBy(F.desc("labelled"), "suffix").limit(OWN_GROUPS).collect()]
    fold = F.lit(OWN_GROUPS) + F.pmod(F.xxhash64("suffix"), F.lit(OTHER_GROUPS))
    for i, s in enumerate(first):
        fold = F.when(F.col("suffix") == s, i).otherwise(fold)
    # a written table's size is known, so Spark sends it along where it is small; beyond that the cuts spread a suffix with most of the pages
    facts = stats.select("suffix", (F.col("n") / max(1, total["n"] or 0)).alias("share"), "mean_length", fold.cast("int").alias("fold"), F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("cut"))
    rows = rows.withColumn("cut", F.pmod(F.xxhash64("page_id", "url"), F.lit(SALTS)).cast("int")).join(facts, ["suffix", "cut"]).drop("suffix", "cut")
    share = max(1, int(min(1.0, fit_rows / max(1, total["labelled"] or 0)) * (1 << 60)))
    sample = rows.where("ruled is not null").where(F.shiftrightunsigned(F.xxhash64("page_id", "url", F.lit(5)), 4) < share).toArrow()  # about fit_rows rows
    sample = sample.sort_by([("url", "ascending"), ("page_id", "ascending")])
    x = features(*[sample.column(c).to_pylist() for c in ("url", "host", "path")], sample.column("share").to_numpy(), sample.column("mean_length").to_numpy())
    y, group = np.array([v == "block" for v in sample.column("ruled").to_pylist()], dtype=float), sample.column("fold").to_numpy()
    models = []
    for g in range(OWN_GROUPS + OTHER_GROUPS):
        taught = group != g
        model = Boosted()
        if taught.any():
            same = next((i for i in range(g) if (taught == (group != i)).all()), None)
            model = models[same] if same is not None else model.fit(x[taught], y[taught])
        else:
            model.start = -20.0
        models.append(model)
    shared = spark.sparkContext.broadcast(models)
    judged = rows.mapInArrow(_verdicts(shared, ["page_id", "host", "path", "rule", "ruled"]), "page_id long, host string, path string, rule string, ruled string, p_block double")
    own = F.when(F.col("p_block") > 0.5, "block").otherwise("allow")
    return judged.select("page_id", "host", "path", "rule", F.coalesce("ruled", own).alias("verdict"), "p_block")


def op6_url_filters(spark, sf_dir: str) -> DataFrame:
    return judge(table(spark, sf_dir, "pages"))
