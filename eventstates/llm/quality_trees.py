"""Quality classifier: histogram gradient-boosted trees over document statistics.

Statistics of the whole text are binned by quantile; each tree grows level by level on histograms of
gradients. A fitted forest is three arrays of complete binary trees, which a whole batch of documents
walks down together, one numpy step per level.

The forest is fitted on at most ``max_rows`` labelled rows, chosen by a hash of their ids; everything
else runs over all rows. Labels, language, source and ids are no inputs of a score.

Edge cases: null and empty texts have all statistics 0 and get a score like any other; without usable
labels, or with labels of one kind only, the score is the smoothed share of good labels; conflicting
labels of one id count by their mean; very long texts are measured whole; ties between splits of equal gain
fall to the statistic and the bin that come first; repeated rows get equal scores; an empty table gives no
rows; other columns pass through, except that one with the name of an added column is replaced.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from collections.abc import Callable, Iterable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .arrow_rows import map_texts
from .common import read
from .quality_rules import SYMBOLS

MAX_ROWS = 20_000
GOOD = 0.7
STATISTICS = (
    "log_words", "word_chars", "symbols_per_word", "distinct_words", "upper_share", "digit_share", "shouts_per_word", "duplicate_lines",
    "repeats_in_a_row", "words_per_line", "commonest_word", "odd_words", "punctuated_words", "short_words", "compressed",
)
UPPER, DIGIT = re.compile(r"[A-ZÀ-ÖØ-Þ]"), re.compile(r"[0-9]")


def statistics(text: str) -> list[float]:
    words = text.split()
    n = len(words)
    if not n:
        return [0.0] * len(STATISTICS)
    lines = [x for x in text.split("\n") if x.strip()]
    counts = Counter(words)
    chars = len(text)
    return [
        float(np.log1p(n)),
        sum(map(len, words)) / n,
        sum(map(text.count, SYMBOLS)) / n,
        len(counts) / n,
        len(UPPER.findall(text)) / chars,
        len(DIGIT.findall(text)) / chars,
        (text.count("!") + text.count("?")) / n,
        1 - len(set(lines)) / max(1, len(lines)),
        sum(map(str.__eq__, words[1:], words)) / n,
        n / max(1, len(lines)),
        max(counts.values()) / n,
        sum(c for w, c in counts.items() if not w.isalpha()) / n,
        sum(c for w, c in counts.items() if w[-1] in ".,;:") / n,
        sum(c for w, c in counts.items() if len(w) <= 3) / n,
        len(zlib.compress(text.encode(), 1)) / chars,
    ]


@dataclass(frozen=True)
class Forest:
    """``feature`` and ``limit`` have a row of inner nodes per tree, ``leaf`` a row of leaves; children of node k are 2k+1, 2k+2."""

    base: float
    feature: np.ndarray
    limit: np.ndarray
    leaf: np.ndarray

    def scores(self, rows: np.ndarray) -> np.ndarray:
        trees, inner = self.feature.shape
        at = np.zeros((len(rows), trees), np.int64)
        tree, row = np.arange(trees)[None, :], np.arange(len(rows))[:, None]
        for _ in range((inner + 1).bit_length() - 1):
            at = 2 * at + 1 + (rows[row, self.feature[tree, at]] > self.limit[tree, at])
        margin = self.base + self.leaf[tree, at - inner].sum(axis=1) if trees else np.full(len(rows), self.base)
        return 1 / (1 + np.exp(-margin))


def fit_forest(rows: np.ndarray, labels: np.ndarray, trees: int = 80, depth: int = 4, rate: float = 0.15, bins: int = 64, ridge: float = 1.0, least: float = 8.0) -> Forest:
    """Second-order boosting of the logistic loss; ``least`` is the smallest hessian sum of ``least``/4 on a side."""
    share = (labels.sum() + 1) / (len(labels) + 2) if len(labels) else 0.5
    base = float(np.log(share / (1 - share)))
    inner, leaves = 2**depth - 1, 2**depth
    if not len(labels) or labels.min() == labels.max():
        return Forest(base, np.zeros((0, inner), np.int64), np.zeros((0, inner)), np.zeros((0, leaves)))
    edges = [np.unique(np.quantile(rows[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(rows.shape[1])]
    code = np.stack([np.searchsorted(e, rows[:, j], side="left") for j, e in enumerate(edges)], axis=1)
    margin = np.full(len(labels), base)
    feature, limit, leaf = np.zeros((trees, inner), np.int64), np.full((trees, inner), np.inf), np.zeros((trees, leaves))
    for t in range(trees):
        p = 1 / (1 + np.exp(-margin))
        g, h = labels - p, p * (1 - p)
        node = np.zeros(len(labels), np.int64)
        for level in range(depth):
            width, first = 2**level, 2**level - 1
            best_gain, best_feature, best_bin = np.full(width, 1e-6), np.zeros(width, np.int64), np.full(width, -1)
            for j, e in enumerate(edges):
                cell = (node - first) * bins + code[:, j]
                gs = np.bincount(cell, g, width * bins).reshape(width, bins).cumsum(axis=1)
                hs = np.bincount(cell, h, width * bins).reshape(width, bins).cumsum(axis=1)
                gt, ht = gs[:, -1:], hs[:, -1:]
                gain = gs**2 / (hs + ridge) + (gt - gs) ** 2 / (ht - hs + ridge) - gt**2 / (ht + ridge)
                gain[(hs < least / 4) | (ht - hs < least / 4)] = -np.inf
                gain[:, len(e) :] = -np.inf
                k = gain.argmax(axis=1)
                better = gain[np.arange(width), k] > best_gain
                best_gain, best_feature, best_bin = np.where(better, gain[np.arange(width), k], best_gain), np.where(better, j, best_feature), np.where(better, k, best_bin)
            for w in np.flatnonzero(best_bin >= 0):
                feature[t, first + w], limit[t, first + w] = best_feature[w], edges[best_feature[w]][best_bin[w]]
            node = 2 * node + 1 + (rows[np.arange(len(rows)), feature[t, node]] > limit[t, node])
        place = node - inner
        leaf[t] = rate * np.bincount(place, g, leaves) / (np.bincount(place, h, leaves) + ridge)
        margin += leaf[t, place]
    return Forest(base, feature, limit, leaf)


def held_out(doc_id: Column) -> Column:
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(4)) == 2


def document_statistics(df: DataFrame, text: str = "text") -> DataFrame:
    """``df`` without its text, with the vector ``statistics``."""

    def start() -> Callable[[list[str]], Iterable[tuple[tuple, int]]]:
        return lambda texts: (((statistics(x),), 200) for x in texts)

    return map_texts(df, text, T.StructType([T.StructField("statistics", T.ArrayType(T.DoubleType()))]), start)


def train_quality(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_ROWS, seed: int = 7) -> Forest:
    """Fit on at most ``max_rows`` labelled documents outside the held-out part (the bound of this module's docstring)."""
    usable = labels.filter(F.col("quality").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    chosen = usable.groupBy("doc_id").agg(F.avg("quality").alias("mean")).orderBy(F.xxhash64(F.col("doc_id"), F.lit(seed)), "doc_id").limit(max_rows)
    joined = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")  # at most max_rows ids
    found = document_statistics(joined).limit(max_rows).collect()
    found.sort(key=lambda r: (r["doc_id"], r["statistics"]))
    rows = np.array([r["statistics"] for r in found], float).reshape(len(found), len(STATISTICS))
    return fit_forest(rows, np.array([r["mean"] >= 0.5 for r in found], float))


def score_quality(df: DataFrame, forest: Forest, text: str = "text", good: float = GOOD) -> DataFrame:
    """``df`` without its text, with ``score`` (rounded to 6 places) and ``predicted``."""
    shipped = df.sparkSession.sparkContext.broadcast(forest)

    def start() -> Callable[[list[str]], Iterable[tuple[tuple, int]]]:
        def kernel(texts: list[str]) -> Iterable[tuple[tuple, int]]:
            for score in shipped.value.scores(np.array([statistics(x) for x in texts], float).reshape(len(texts), len(STATISTICS))):
                yield (round(float(score), 6), int(round(float(score), 6) >= good)), 16

        return kernel

    return map_texts(df, text, T.StructType([T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType())]), start)


def op10_quality_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    forest = train_quality(docs, read(spark, sf_dir, "labels"))
    return score_quality(docs, forest).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")
