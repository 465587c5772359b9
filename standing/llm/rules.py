"""Quality by a sparse ensemble of rules.

Boosted trees over statistics of the text are taken apart into their paths; each path is a conjunction of
comparisons. A lasso logistic model chooses few of them and gives them weights. The chosen rules are compiled
into one Spark column expression over the statistics' columns.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import trees
from .common import ship_package, utf8

STATISTICS = (
    "n_chars", "n_words", "n_lines", "mean_word", "symbol_share", "exclaim_share", "pipe_share", "upper_share", "digit_share", "punct_share", "stop_per_line",
    "dup_line_share", "unique_word_share", "repeat_next_share", "longest_run", "symbol_word_share", "longest_word", "mean_line", "top_word_share", "repeat_pair_share",
)
_SYMBOLS = b"#*$%&|<>"
_UPPER = bytes(range(65, 91))
_DIGITS = bytes(range(48, 58))
_PUNCT = b".,;:?'\"()-"


def _count(data: bytes, of: bytes) -> int:
    return len(data) - len(data.translate(None, of))


def statistics(text: str | None) -> tuple[float, ...]:
    """The numbers named in STATISTICS, of a whole text; an empty text has zeros."""
    data = utf8(text)
    words = data.split()
    if not words:
        return (float(len(data)),) + (0.0,) * (len(STATISTICS) - 1)
    n, size = len(words), len(data)
    lines = [x for x in data.split(b"\n") if x.strip()]
    symbols = _count(data, _SYMBOLS)
    ids: dict[bytes, int] = {}
    seq = np.fromiter((ids.setdefault(w, len(ids)) for w in words), np.int64, n)
    counts = np.bincount(seq)
    same = seq[1:] == seq[:-1]
    edges = np.flatnonzero(np.concatenate([[True], ~same, [True]]))
    pairs = np.unique(seq[1:] * len(ids) + seq[:-1]).size if n > 1 else 0
    marked = data.count(b"!") + symbols
    lengths = list(map(len, words))
    return (
        float(size), float(n), float(len(lines)), sum(lengths) / n, symbols / size, data.count(b"!") / n, data.count(b"|") / n, _count(data, _UPPER) / size, _count(data, _DIGITS) / size, _count(data, _PUNCT) / n, data.count(b".") / len(lines),
        1 - len(set(lines)) / len(lines), len(ids) / n, float(same.sum()) / n, float(np.diff(edges).max()), min(marked / n, 9.0), float(max(lengths)), size / len(lines), float(counts.max()) / n, 1 - pairs / max(1, n - 1),
    )


@dataclass
class RuleModel:
    """rules: conjunctions of (statistic, at most?, cut) with a weight each."""

    rules: list[tuple[tuple[tuple[str, bool, float], ...], float]]
    bias: float

    def margin(self) -> Column:
        """The ensemble as a column over columns of statistics. Rules with a shared beginning share its comparison."""
        total = F.lit(self.bias)
        for way, weight in self.rules:
            holds = F.lit(True)
            for name, low, cut in way:
                holds = holds & ((F.col(name) <= cut) if low else (F.col(name) > cut))
            total = total + F.when(holds, F.lit(weight)).otherwise(0.0)
        return total

    def score(self) -> Column:
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-self.margin()))

    def score_rows(self, x: np.ndarray) -> np.ndarray:
        z = np.full(len(x), self.bias)
        for way, weight in self.rules:
            holds = np.ones(len(x), dtype=bool)
            for name, low, cut in way:
                v = x[:, STATISTICS.index(name)]
                holds &= (v <= cut) if low else (v > cut)
            z += weight * holds
        return 1 / (1 + np.exp(-z))


def simplified(way: list[tuple[int, bool, float]]) -> tuple[tuple[str, bool, float], ...]:
    """One comparison per statistic and direction, in order."""
    best: dict[tuple[int, bool], float] = {}
    for j, low, cut in way:
        k = (j, low)
        best[k] = cut if k not in best else min(best[k], cut) if low else max(best[k], cut)
    return tuple((STATISTICS[j], low, cut) for (j, low), cut in sorted(best.items()))


def lasso(x: np.ndarray, y: np.ndarray, penalty: float, steps: int = 250) -> tuple[np.ndarray, float]:
    """Logistic weights with an absolute penalty, by accelerated proximal gradient steps; the bias is free."""
    n, d = x.shape
    mean = min(max(y.mean(), 1e-3), 1 - 1e-3)
    theta = np.concatenate([np.zeros(d), [np.log(mean / (1 - mean))]])
    full = np.column_stack([x, np.ones(n)])
    v = np.ones(d + 1)
    for _ in range(20):  # the largest eigenvalue, for the step
        v = full.T @ (full @ v)
        v /= np.linalg.norm(v)
    rate = 4 * n / float(np.linalg.norm(full @ v) ** 2)
    ahead, t = theta.copy(), 1.0
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(full @ ahead, -30, 30)))
        new = ahead - rate * (full.T @ (p - y)) / n
        new[:-1] = np.sign(new[:-1]) * np.maximum(np.abs(new[:-1]) - rate * penalty, 0)
        t2 = (1 + np.sqrt(1 + 4 * t * t)) / 2
        ahead, theta, t = new + (t - 1) / t2 * (new - theta), new, t2
    return theta[:-1], float(theta[-1])


def fit(x: np.ndarray, y: np.ndarray, *, rounds: int = 30, depth: int = 3, penalty: float = 0.0005) -> RuleModel:
    boosted = trees.fit(x, y, rounds=rounds, depth=depth, rate=0.15, columns=0.6, least=8.0)
    ways = list(dict.fromkeys(simplified(w) for t in boosted.shapes for w in t.paths()))
    if not ways:
        return RuleModel([], boosted.base)
    columns = []
    for way in ways:
        holds = np.ones(len(x), dtype=bool)
        for name, low, cut in way:
            v = x[:, STATISTICS.index(name)]
            holds &= (v <= cut) if low else (v > cut)
        columns.append(holds)
    holds = np.stack(columns, axis=1)
    _, first = np.unique(holds, axis=1, return_index=True)  # rules that hold for the same rows are one
    first = np.sort(first)
    w, b = lasso(holds[:, first].astype(float), y, penalty)
    return RuleModel([(ways[j], float(v)) for j, v in zip(first, w, strict=True) if abs(v) > 1e-3], b)


def with_statistics(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", extra: dict[str, Column] | None = None) -> DataFrame:
    """doc_id, further columns of extra (bigint, no nulls needed) and the STATISTICS of each row's whole text."""
    ship_package(docs.sparkSession)
    more = list(extra or {})

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            out = pd.DataFrame([statistics(t) for t in f["text"]], columns=list(STATISTICS), dtype=float)
            for k, c in enumerate(["doc_id", *more]):
                out.insert(k, c, f[c].array)
            yield out

    plain = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), *[c.alias(n) for n, c in (extra or {}).items()])
    kinds = [f"{c} {plain.schema[c].dataType.simpleString()}" for c in ("doc_id", *more)]
    return plain.mapInPandas(run, ", ".join([*kinds, *(f"{s} double" for s in STATISTICS)]))


def held_out(id_col: str = "doc_id") -> Column:
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 == 0


def train(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", sample: int = 12000) -> RuleModel:
    """Learn from at most `sample` rows of documents with a label that aren't held out, chosen by a hash of the id.

    Without labels all texts score 0.5; with labels of one class they score alike.
    """
    usable = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull() & ~held_out(id_col))
    picked = usable.groupBy(F.col(id_col).alias("doc_id")).agg(F.max(label_col).cast("long").alias("label_")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).join(F.broadcast(picked), "doc_id")
    # Ids that stand in several rows could make them more than the sample.
    stats = with_statistics(rows, extra={"label_": F.col("label_")}).orderBy(F.xxhash64("doc_id"), "doc_id", *STATISTICS).limit(sample)
    got = stats.toPandas().sort_values(["doc_id", *STATISTICS], ignore_index=True)
    if not len(got):
        return RuleModel([], 0.0)
    return fit(got[list(STATISTICS)].to_numpy(), got["label_"].to_numpy(dtype=float))


def classify(docs: DataFrame, model: RuleModel, *, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.3) -> DataFrame:
    """Per row of docs: doc_id, held_out (null ids are not), score and predicted.

    Null texts score as empty ones, texts of any length are read whole, equal texts score alike. Repeated rows give
    repeated rows, an empty table gives none, extra columns are not looked at.
    """
    stats = with_statistics(docs, id_col=id_col, text_col=text_col)
    scored = stats.select("doc_id", F.coalesce(held_out("doc_id"), F.lit(False)).alias("held_out"), model.score().alias("score"))
    return scored.withColumn("predicted", (F.col("score") >= threshold).cast("int"))
