"""Toxicity by a chain of linear classifiers.

Categories are predicted one after another. Each is a logistic model over the words of a text and their
beginnings, and over the probabilities of the categories before it. Those models learn from out-of-fold
probabilities of the earlier ones, so that they see them as erroneous as they will be later.

Labels say only whether a text is toxic. The categories before the last are kinds of toxicity that are found in the
training rows: toxic texts are grouped by the telling features that they share (`kinds`), and each group is a
category of its own. The threshold comes from the training rows too: the one with the best F score of the last
link's out-of-fold probabilities, precision weighing twice as much as recall.

Training takes a bounded sample of labelled rows (`sample`, chosen by a hash of the id); scoring reads all texts.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import giving_back, ship_package, written

#: Least evidence for a feature: with hundreds of thousands of them, some with less turn up by chance.
EVIDENCE = 16.0
PREFIXES = (4, 5, 6, 7, 8)
_WORD = re.compile(r"[^\W\d_]+")


def words_in(text: str | None) -> set[str]:
    return set(_WORD.findall(text.lower())) if text else set()


def features(words: set[str]) -> set[str]:
    """Words, and beginnings of longer words: p* if a word has it, p** and p*** if two and four different ones have.

    Beginnings carry over to inflected forms; several forms of one beginning say more than one, which chance can make.
    """
    found, count = set(words), {}
    for w in words:
        for k in PREFIXES:
            if len(w) > k:
                count[w[:k]] = count.get(w[:k], 0) + 1
    for p, n in count.items():
        found.add(p + "*")
        if n > 1:
            found.add(p + "**")
            if n > 3:
                found.add(p + "***")
    return found


@dataclass
class Linear:
    """Weights of features and of the probabilities of earlier categories."""

    weights: dict
    earlier: np.ndarray
    bias: float

    def margin(self, found: set[str], before: list[float]) -> float:
        w = self.weights
        total = self.bias
        for f in found:
            if f in w:
                total += w[f]
        for a, b in zip(self.earlier, before, strict=True):
            total += a * b
        return total


def logistic(z):
    return 1 / (1 + np.exp(-np.clip(z, -35, 35)))


def code_of(feature: str) -> int:
    return zlib.crc32(feature.encode("utf-8", "surrogatepass"))


class Table:
    """The features of the training texts that occur in `least` texts or more, as pairs (row, column).

    While it is fitted a feature is its 32-bit code, so the driver holds numbers only: an array of distinct codes a text.
    """

    def __init__(self, codes: list[np.ndarray], least: int = 3) -> None:
        found, count = np.unique(np.concatenate(codes), return_counts=True) if codes else (np.empty(0, np.uint32), np.empty(0, int))
        self.codes = found[count >= least]
        cols = []
        for c in codes:
            at = np.searchsorted(self.codes, c)
            at = at[at < len(self.codes)] if not len(self.codes) else np.where(self.codes[np.minimum(at, len(self.codes) - 1)] == c, at, -1)
            cols.append(at[at >= 0].astype(np.int32))
        self.row = np.repeat(np.arange(len(codes), dtype=np.int32), [len(c) for c in cols])
        self.col = np.concatenate(cols) if cols else np.empty(0, dtype=np.int32)
        self.n = len(codes)


def codes_of(words: str) -> np.ndarray:
    """Distinct codes of the features of a text, given as its words."""
    return np.fromiter(set(map(code_of, features(set(words.split())))), np.uint32)


def names_of(words: str, wanted: set[int]) -> dict[int, set[str]]:
    """The features of a text whose codes are wanted."""
    named: dict[int, set[str]] = {}
    for f in features(set(words.split())):
        if (c := code_of(f)) in wanted:
            named.setdefault(c, set()).add(f)
    return named


def chosen_features(table: Table, rows: np.ndarray, y: np.ndarray, most: int, least: int = 3) -> np.ndarray:
    """Columns that tell most over the given rows, by the smoothed log ratio of shares times the root of their count."""
    width = len(table.codes)
    inside = rows[table.row]
    a = np.bincount(table.col[inside & (y[table.row] > 0)], minlength=width)
    b = np.bincount(table.col[inside & (y[table.row] <= 0)], minlength=width)
    n1, n0 = max(1, int(y[rows].sum())), max(1, int((1 - y[rows]).sum()))
    r = np.log((a + 0.1) / (n1 + 0.2)) - np.log((b + 0.1) / (n0 + 0.2))
    # What a feature tells beyond chance: twice the log-likelihood ratio of its texts' classes against the share of positives.
    share = min(max(n1 / (n1 + n0), 1e-6), 1 - 1e-6)
    gain = 2 * (a * np.log(np.maximum(a, 1e-9) / np.maximum(a + b, 1) / share) + b * np.log(np.maximum(b, 1e-9) / np.maximum(a + b, 1) / (1 - share)))
    telling = np.flatnonzero((gain > EVIDENCE) & (((r > 2) & (a >= least)) | (r < -2)))
    value = np.abs(r[telling]) * np.sqrt(np.maximum(a, b)[telling])
    return telling[np.argsort(-value, kind="stable")[:most]]


def fit_linear(table: Table, rows: np.ndarray, before: np.ndarray, y: np.ndarray, *, most: int, ridge: float = 0.1, steps: int = 200) -> tuple[Linear, np.ndarray]:
    """A model fitted on the given rows, and its margins for all rows. Accelerated gradient steps with a scale per weight."""
    cols = chosen_features(table, rows, y, most)
    place = np.full(len(table.codes), -1)
    place[cols] = np.arange(len(cols))
    used = place[table.col] >= 0
    r, c = table.row[used], place[table.col[used]]
    d, e, n = len(cols), before.shape[1], int(rows.sum())
    here = rows.astype(float)
    positive = float(y[rows].sum())
    theta = np.concatenate([np.zeros(d + e), [np.log((positive + 0.5) / (n - positive + 0.5))]])
    ahead, t = theta.copy(), 1.0
    each = np.maximum(1, np.bincount(r, minlength=table.n)) + e + 1  # bounds the curvature that a row adds
    curve = np.concatenate([np.bincount(c, weights=(each * here)[r], minlength=d), before.T @ (each * here), [(each * here).sum()]]) / 4 + ridge

    def margins(v: np.ndarray) -> np.ndarray:
        return np.bincount(r, weights=v[c], minlength=table.n) + before @ v[d : d + e] + v[-1]

    for _ in range(steps):
        g = (logistic(margins(ahead)) - y) * here
        grad = np.concatenate([np.bincount(c, weights=g[r], minlength=d) + ridge * ahead[:d], before.T @ g + ridge * ahead[d : d + e], [g.sum()]])
        new = ahead - grad / curve
        t2 = (1 + np.sqrt(1 + 4 * t * t)) / 2
        ahead, theta, t = new + (t - 1) / t2 * (new - theta), new, t2
    made = Linear({int(table.codes[j]): float(x) for j, x in zip(cols, theta[:d], strict=True) if abs(x) > 1e-4}, theta[d : d + e], float(theta[-1]))
    return made, margins(theta)


def kinds(table: Table, y: np.ndarray, n_kinds: int, *, most: int = 200, rounds: int = 20) -> dict[str, np.ndarray]:
    """Targets kind_1, kind_2, …: positive rows grouped by the telling features that they share, by k-means on unit vectors.

    The first centre is the commonest feature, each other one the row that is farthest from those before. Positive rows
    without a telling feature are of no kind. Ties go to the earlier kind, so equal rows are of one kind.
    """
    cols = chosen_features(table, np.ones(table.n, dtype=bool), y, most)
    share = np.bincount(table.col, weights=y[table.row], minlength=len(table.codes)) / np.maximum(1, np.bincount(table.col, minlength=len(table.codes)))
    cols = cols[share[cols] > (y.mean() if len(y) else 0)]
    place = np.full(len(table.codes), -1)
    place[cols] = np.arange(len(cols))
    used = (place[table.col] >= 0) & (y[table.row] > 0)
    x = np.zeros((table.n, len(cols)))
    x[table.row[used], place[table.col[used]]] = 1
    some = np.flatnonzero(x.sum(axis=1) > 0)
    of = np.full(table.n, -1)
    if len(some):
        unit = x[some] / np.linalg.norm(x[some], axis=1, keepdims=True)
        centres = [np.eye(len(cols))[int(x.sum(axis=0).argmax())]]
        while len(centres) < n_kinds:
            centres.append(unit[int((unit @ np.array(centres).T).max(axis=1).argmin())])
        centre = np.array(centres)
        for _ in range(rounds):
            near = (unit @ centre.T).argmax(axis=1)
            sums = np.array([unit[near == k].sum(axis=0) if (near == k).any() else centre[k] for k in range(n_kinds)])
            centre = sums / np.maximum(np.linalg.norm(sums, axis=1, keepdims=True), 1e-12)
        of[some] = (unit @ centre.T).argmax(axis=1)
    return {f"kind_{k + 1}": (of == k).astype(float) for k in range(n_kinds)}


@dataclass
class Chain:
    """A model per category in order; the last is toxicity itself, which from threshold on holds."""

    links: dict[str, Linear]
    threshold: float


def best_threshold(p: np.ndarray, y: np.ndarray) -> float:
    """The threshold with the best F score, the largest of several, in the middle between the probabilities on both sides; 0.5 if all rows are alike.

    The score weighs precision twice as much as recall: clean texts are to be left alone.
    """
    if not len(y) or y.min() == y.max():
        return 0.5
    order = np.argsort(-p, kind="stable")
    s, hits = p[order], np.cumsum(y[order])
    f = 1.5 * hits / (np.arange(1, len(y) + 1) + 0.5 * y.sum())
    f[:-1][s[:-1] == s[1:]] = -1  # equal probabilities fall on one side
    k = int(f.argmax())
    return float((s[k] + (s[k + 1] if k + 1 < len(s) else 0)) / 2)


def fit_chain(codes: list[np.ndarray], toxic: np.ndarray, folds: np.ndarray, *, n_kinds: int = 2, most: int = 1000, n_folds: int = 5) -> Chain:
    """A model for each kind and for toxicity. Each category's out-of-fold probabilities are inputs of those after it.

    The models' weights are by codes; named() gives them their features' names.
    """
    n, table = len(codes), Table(codes)
    del codes
    before, links, everywhere = np.zeros((n, 0)), {}, np.ones(n, dtype=bool)
    for name, y in (kinds(table, toxic, n_kinds) | {"toxic": toxic}).items():
        links[name], _ = fit_linear(table, everywhere, before, y, most=most)
        out = np.full(n, float(y.mean()) if n else 0.0)
        for fold in range(n_folds):
            outside = folds == fold
            if outside.any() and not outside.all():
                _, z = fit_linear(table, ~outside, before, y, most=most)
                out[outside] = logistic(z[outside])
        before = np.column_stack([before, out])
    return Chain(links, best_threshold(before[:, -1], toxic))


def named(chain: Chain, names: dict[int, set[str]]) -> Chain:
    """The chain with weights by features instead of codes; features that share a code share its weight."""
    return Chain({n: Linear({f: x for c, x in m.weights.items() for f in sorted(names.get(c, ()))}, m.earlier, m.bias) for n, m in chain.links.items()}, chain.threshold)


class Scorer:
    """Probabilities of all categories of a text."""

    def __init__(self, chain: Chain) -> None:
        self.links = list(chain.links.values())
        self.known = frozenset(f for m in self.links for f in m.weights)
        self.starts = frozenset(f[: PREFIXES[0]] for f in self.known if f.endswith("*"))

    def __call__(self, text: str | None) -> list[float]:
        known, starts, first = self.known, self.starts, PREFIXES[0]
        words = words_in(text)
        # Words with a beginning that matters are looked at together, for their counts.
        found = (words | features({w for w in words if w[:first] in starts})) & known
        given: list[float] = []
        for m in self.links:
            given.append(float(logistic(m.margin(found, given))))
        return given


def training_rows(docs: DataFrame, labels: DataFrame, *, id_col: str, text_col: str, label_col: str, sample: int) -> DataFrame:
    """doc_id, label and the distinct words of at most `sample` rows of documents with a label, chosen by a hash of the id."""
    picked = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull()).groupBy(F.col(id_col).alias("doc_id")).agg(F.max(label_col).alias("label"))
    picked = picked.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            yield pd.DataFrame({"doc_id": f["doc_id"], "label": f["label"], "words": [" ".join(sorted(words_in(t))) for t in f["text"]]})

    # At most `sample` ids and labels are broadcast.
    kind = docs.schema[id_col].dataType.simpleString()
    texts = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).join(F.broadcast(picked), "doc_id")
    rows = written(texts.select("doc_id", "text", F.col("label").cast("int").alias("label")).mapInPandas(run, f"doc_id {kind}, label int, words string"), "toxic-rows")
    # Ids that stand in several rows could make them more than the sample.
    return rows.orderBy(F.xxhash64("doc_id", "words"), "doc_id", "words").limit(sample) if rows.count() > sample else rows


def train(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", sample: int = 6000) -> Chain:
    """The chain learned from a bounded sample of labelled documents. Without labels, or with labels of one class, all texts get one probability."""
    ship_package(docs.sparkSession)
    rows = training_rows(docs, labels, id_col=id_col, text_col=text_col, label_col=label_col, sample=sample)

    def coded(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            yield pd.DataFrame({"doc_id": f["doc_id"], "label": f["label"], "codes": pd.Series([np.sort(codes_of(w)).tobytes() for w in f["words"]], dtype=object)})

    kind = rows.schema["doc_id"].dataType.simpleString()
    got = rows.mapInPandas(coded, f"doc_id {kind}, label int, codes binary").toPandas().sort_values(["doc_id", "label", "codes"], ignore_index=True)
    codes, toxic = [np.frombuffer(c, dtype=np.uint32) for c in got["codes"]], got["label"].to_numpy(dtype=float)
    del got
    chain = fit_chain(codes, toxic, np.arange(len(toxic)) % 5)
    wanted = {c for m in chain.links.values() for c in m.weights}

    def found(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            pairs = {(c, x) for w in f["words"] for c, xs in names_of(w, wanted).items() for x in xs}
            yield pd.DataFrame(sorted(pairs), columns=["code", "feature"])

    names: dict[int, set[str]] = {}
    for r in rows.mapInPandas(found, "code long, feature string").distinct().collect():  # of codes with a weight only
        names.setdefault(r["code"], set()).add(r["feature"])
    return named(chain, names)


def classify(docs: DataFrame, chain: Chain, *, id_col: str = "doc_id", text_col: str = "text", threshold: float | None = None, keep_columns: bool = False) -> DataFrame:
    """Per row of docs its id, a probability per category (p_<name>) and is_toxic (that of the last is threshold or more, the chain's own if none is given).

    Null and empty texts have no features, so the chain's biases decide; texts of any length are read whole. Repeated
    rows give repeated rows, an empty table gives none, extra columns are not looked at. keep_columns returns all
    columns of docs of the rows that aren't toxic instead.
    """
    ship_package(docs.sparkSession)
    score, least = Scorer(chain), chain.threshold if threshold is None else threshold
    names = [f"p_{n}" for n in chain.links]
    kind = docs.schema[id_col].dataType.simpleString()
    if keep_columns:
        # Python sees the texts only and gives back one flag each; the rows stay in the JVM.
        @F.pandas_udf("boolean")
        @giving_back
        def clean(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
            for texts in batches:
                yield pd.Series([score(t)[-1] < least for t in texts], dtype=bool)

        return docs.where(clean(F.col(text_col)))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            out = pd.DataFrame([score(t) for t in f["text"]], columns=names, dtype=float)
            out.insert(0, "doc_id", f["doc_id"].array)
            out["is_toxic"] = out[names[-1]] >= least
            yield out

    plain = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    return plain.mapInPandas(run, f"doc_id {kind}, " + ", ".join(f"{n} double" for n in names) + ", is_toxic boolean")
