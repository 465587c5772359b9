"""Quality rules with line sequence labelling.

A linear-chain conditional random field labels every line of a text as content or boilerplate; Viterbi decoding
finds the likeliest sequence, and the share of content characters decides whether a text stays. Counts of the
base rules are exact over whole texts.

The field is trained on a bounded sample of labelled documents (`sample`). Labels are of documents, lines have none:
a line starts with its document's label, a model of single lines is fitted to those, and lines that it tells clearly
from their document get the other label (`relabelled`), so that a sound opening of a junk text is content and a junk
block in a good text is boilerplate. The field learns from those sequences and from as many spliced ones, in which a
block of a text of one label stands inside a text of the other; so labels change within sequences, as they do in texts.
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

from .common import ship_package, utf8

SYMBOLS = b"#*$%&|<>"
SPACE = b" \t\n\r\x0b\x0c"
_HINTS = re.compile(rb"(?i)cookie|subscribe|sign in|log ?in|click here|share this|all rights reserved|privacy policy|newsletter|read more|javascript")
FEATURES = (
    "always", "marks_some", "marks_many", "marks_most", "exclaims", "pipes", "capitals", "repeats", "repeats_much", "seen_before", "one_word", "few_words", "long_line",
    "ends_sentence", "no_sentence", "digits", "hint", "bullets", "first", "last",
)
_UPPER, _LOWER, _DIGIT = bytes(range(65, 91)), bytes(range(97, 123)), bytes(range(48, 58))


def _count(data: bytes, of: bytes) -> int:
    return len(data) - len(data.translate(None, of))


def line_features(lines: list[bytes]) -> np.ndarray:
    """A row of 0/1 per line that has a word."""
    out = np.zeros((len(lines), len(FEATURES)), dtype=np.float64)
    seen: set[bytes] = set()
    for i, line in enumerate(lines):
        words = line.split()
        n, size = len(words), len(line)
        marks = _count(line, SYMBOLS)
        upper, lower = _count(line, _UPPER), _count(line, _LOWER)
        again = sum(a == b for a, b in zip(words, words[1:], strict=False))
        exclaims, pipes = line.count(b"!"), line.count(b"|")
        ends = words[-1][-1:] in b".!?:;\"'" if words else False
        out[i] = (
            1, 0 < marks < 0.1 * n, 0.1 * n <= marks < n, marks >= n, exclaims > 0.3 * n, pipes > 0.1 * n, upper > lower, 0 < again <= 0.2 * n, again > 0.2 * n, line in seen, n == 1, 1 < n < 5, n > 60,
            ends, not ends and n > 5, _count(line, _DIGIT) > 0.2 * size, bool(_HINTS.search(line)), words[0] in (b"-", b"*", b"|") if words else False, i == 0, i == len(lines) - 1,
        )
        seen.add(line)
    return out


@dataclass
class Field:
    """Weights (features, 2) and transitions (2, 2); label 1 is content."""

    weights: np.ndarray
    moves: np.ndarray

    def viterbi(self, feats: np.ndarray) -> np.ndarray:
        """The likeliest labels; content wins ties."""
        scores = (feats @ self.weights).tolist()
        (m00, m01), (m10, m11) = self.moves.tolist()
        back: list[tuple[int, int]] = []
        a, b = scores[0]
        for s0, s1 in scores[1:]:
            p0, p1 = int(b + m10 >= a + m00), int(b + m11 >= a + m01)
            back.append((p0, p1))
            a, b = (b + m10 if p0 else a + m00) + s0, (b + m11 if p1 else a + m01) + s1
        at = int(b >= a)
        out = [at]
        for p in reversed(back):
            at = p[at]
            out.append(at)
        return np.array(out[::-1])


Sequence = tuple[np.ndarray, np.ndarray]  # features and labels of the lines


def fit_field(seqs: list[Sequence], *, steps: int = 120, ridge: float = 1.0) -> Field:
    """Maximum likelihood with a squared penalty. All sequences of like length go through forward and backward together."""
    d = len(FEATURES)
    w, m = np.zeros((d, 2)), np.zeros((2, 2))
    groups: dict[int, list[int]] = {}
    for i, (s, _) in enumerate(seqs):
        if len(s):
            groups.setdefault(1 << (len(s) - 1).bit_length(), []).append(i)
    packed = []
    for top, members in groups.items():
        x = np.zeros((len(members), top, d))
        there = np.zeros((len(members), top))
        y = np.zeros((len(members), top), dtype=np.int64)
        for k, i in enumerate(members):
            n = len(seqs[i][0])
            x[k, :n], y[k, :n], there[k, :n] = *seqs[i], 1
        packed.append((x, there, y))
    total = max(1.0, sum(t.sum() for _, t, _ in packed))
    g2w, g2m = np.full_like(w, 1e-8), np.full_like(m, 1e-8)
    for _ in range(steps):
        gw, gm = -ridge * w, -ridge * m
        for x, there, y in packed:
            n, top, _ = x.shape
            scores = x @ w
            alpha, beta = np.zeros((n, top, 2)), np.zeros((n, top, 2))
            alpha[:, 0] = scores[:, 0]
            for t in range(1, top):
                z = alpha[:, t - 1, :, None] + m[None]
                alpha[:, t] = np.where(there[:, t, None] > 0, np.logaddexp(z[:, 0], z[:, 1]) + scores[:, t], alpha[:, t - 1])
            for t in range(top - 2, -1, -1):
                z = m[None] + (scores[:, t + 1] + beta[:, t + 1])[:, None, :]
                beta[:, t] = np.where(there[:, t + 1, None] > 0, np.logaddexp(z[..., 0], z[..., 1]), 0)
            norm = np.logaddexp(alpha[:, -1, 0], alpha[:, -1, 1])
            p = np.exp(alpha + beta - norm[:, None, None]) * there[..., None]
            true = np.stack([there * (y == 0), there * (y == 1)], axis=-1)
            gw = gw + np.einsum("ntd,ntk->dk", x, true - p)
            if top > 1:
                pair = np.exp(alpha[:, :-1, :, None] + m[None, None] + (scores[:, 1:] + beta[:, 1:])[:, :, None, :] - norm[:, None, None, None]) * there[:, 1:, None, None]
                seen = np.zeros((2, 2))
                np.add.at(seen, (y[:, :-1], y[:, 1:]), there[:, 1:])
                gm = gm + seen - pair.sum(axis=(0, 1))
        gw, gm = gw / total, gm / total
        g2w, g2m = g2w + gw**2, g2m + gm**2
        w, m = w + 0.5 * gw / np.sqrt(g2w), m + 0.2 * gm / np.sqrt(g2m)
    return Field(w, m)


_FIRST, _LAST = FEATURES.index("first"), FEATURES.index("last")


def relabelled(seqs: list[np.ndarray], labels: list[int], *, sure: float = 0.9, prior: float = 5.0, rounds: int = 3) -> list[Sequence]:
    """Line labels from document labels: a line keeps its document's label unless lines of its features say the other one with a share of sure.

    Shares are of all lines of a label, so the rarer label is heard; prior lines of either label stand in for what
    is seldom seen. Each round counts with the labels of the round before.
    """
    made = [(s, np.full(len(s), k, dtype=np.int64)) for s, k in zip(seqs, labels, strict=True)]
    if not made:
        return made
    x = np.concatenate(seqs)
    x[:, [_FIRST, _LAST]] = 0
    _, of = np.unique(x, axis=0, return_inverse=True)
    of, own = of.ravel(), np.concatenate([y for _, y in made])
    y = own
    for _ in range(rounds):
        n = np.bincount(y, minlength=2)
        if not n.all():
            break
        bad, good = (np.bincount(of, weights=y == k) / n[k] for k in (0, 1))
        rest = prior / n.min()
        share = (good + rest) / (good + bad + 2 * rest)
        y = np.where(share[of] > sure, 1, np.where(share[of] < 1 - sure, 0, own))
    ends = np.cumsum([len(s) for s in seqs])
    return list(zip(seqs, np.split(y, ends[:-1]), strict=True))


def spliced(seqs: list[Sequence], seed: int = 5) -> list[Sequence]:
    """Sequences with a block of another one inside, whose labels are mostly the other one's: one for each of seqs where there are both."""
    rng = np.random.default_rng(seed)
    sides = [[q for q in seqs if len(q[1]) and q[1].mean() < 0.5], [q for q in seqs if len(q[1]) and q[1].mean() >= 0.5]]
    out: list[Sequence] = []
    if not all(sides):
        return out
    for x, y in sides[0] + sides[1]:
        other = sides[int(y.mean() < 0.5)]
        bx, by = other[int(rng.integers(len(other)))]
        begin = int(rng.integers(len(by)))
        stop, at = begin + 1 + int(rng.integers(min(len(by) - begin, 2 * len(y)))), int(rng.integers(len(y) + 1))
        mixed = np.concatenate([x[:at], bx[begin:stop], x[at:]])
        mixed[:, [_FIRST, _LAST]] = 0
        mixed[0, _FIRST] = mixed[-1, _LAST] = 1
        out.append((mixed, np.concatenate([y[:at], by[begin:stop], y[at:]])))
    return out


def lines_with_words(data: bytes) -> list[bytes]:
    return [x for x in data.split(b"\n") if x.translate(None, SPACE)]


def repeated_window_words(words: list[bytes], width: int = 8) -> int:
    """Words inside windows of width words that occur twice or more in the text, exactly: windows are numbered by pairs of halves."""
    n = len(words)
    if n <= width:
        return 0
    ids: dict[bytes, int] = {}
    seq = np.fromiter((ids.setdefault(w, len(ids)) for w in words), np.int64, n)
    if len(ids) == n:
        return 0
    size = 1
    while size < width:
        pairs = seq[: len(seq) - size] * (int(seq.max()) + 1) + seq[size:]
        _, seq = np.unique(pairs, return_inverse=True)
        size *= 2
    often = np.bincount(seq)[seq] > 1
    edge = np.zeros(n + 1, dtype=np.int64)
    starts = np.flatnonzero(often)
    np.add.at(edge, starts, 1)
    np.add.at(edge, starts + width, -1)
    return int((np.cumsum(edge[:n]) > 0).sum())


def base_counts(text: str | None) -> tuple[int, int, int, int, int]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words of a whole text; a null text has none."""
    data = utf8(text)
    words = data.split()
    # code points: every byte but those that continue one, less white space
    chars = (len(text) if text else 0) - _count(data, SPACE)
    lines = lines_with_words(data)
    return len(words), chars, _count(data, SYMBOLS), len(lines) - len(set(lines)), repeated_window_words(words)


def content_share(text: str | None, field: Field) -> float:
    """Share of the characters of lines labelled content; 0 of a text without words."""
    lines = lines_with_words(utf8(text))
    if not lines:
        return 0.0
    labels = field.viterbi(line_features(lines))
    sizes = np.array([len(x) for x in lines])
    return float((sizes * labels).sum() / sizes.sum())


def train(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", sample: int = 4000, run_lines: int = 128, runs: int = 32) -> Field:
    """Learn from at most `sample` rows of documents with a label, chosen by a hash of the id.

    Texts are cut into runs of run_lines lines; of a text with more than `runs` runs those with the least hashes are
    learned from, wherever they stand. Without labels, or with labels of one class, all lines get one label.
    """
    ship_package(docs.sparkSession)
    picked = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull()).groupBy(F.col(id_col).alias("doc_id")).agg(F.max(label_col).cast("long").alias("label_")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            rows = []
            for i, label, t in zip(f["doc_id"], f["label_"], f["text"], strict=True):
                feats = np.packbits(line_features(lines_with_words(utf8(t))).astype(np.uint8), axis=1)
                cuts = [feats[k : k + run_lines].tobytes() for k in range(0, len(feats), run_lines)]
                if len(cuts) > runs:
                    cuts = [cuts[k] for k in sorted(sorted(range(len(cuts)), key=lambda k: zlib.crc32(cuts[k]))[:runs])]  # noqa: B023
                rows += [(i, label, k, c) for k, c in enumerate(cuts)]
            yield pd.DataFrame(rows, columns=["doc_id", "label_", "place", "code"])

    # At most `sample` ids and labels are broadcast. Ids that stand in several rows could make them more than the sample.
    kind = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).join(F.broadcast(picked), "doc_id")
    cut = rows.select("doc_id", "text", "label_").mapInPandas(run, f"doc_id {kind}, label_ long, place int, code binary")
    got = cut.orderBy(F.xxhash64("doc_id"), "doc_id", "place", "code").limit(sample * 4).toPandas().sort_values(["doc_id", "label_", "place", "code"], ignore_index=True)
    width = -(-len(FEATURES) // 8)
    seqs = [np.unpackbits(np.frombuffer(c, dtype=np.uint8).reshape(-1, width), axis=1)[:, : len(FEATURES)].astype(float) for c in got["code"]]
    own = relabelled(seqs, [int(bool(x)) for x in got["label_"]])
    return fit_field(own + spliced(own))


def judge(docs: DataFrame, field: Field, *, id_col: str = "doc_id", text_col: str = "text", least_words: int = 20, repeat_percent: int = 30, least_content: float = 0.5) -> DataFrame:
    """A row per row of docs: doc_id, the five base counts, base_failed, content_share and kept.

    A null or empty text has no words and fails the base rules; a text of any length is read whole. Lines that score
    alike under both labels are content. Repeated rows give repeated rows, an empty table gives none, extra columns are
    not looked at.
    """
    ship_package(docs.sparkSession)
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            out = pd.DataFrame([base_counts(t) for t in f["text"]], columns=names, dtype=np.int64)
            out["content_share"] = [content_share(t, field) for t in f["text"]]
            out.insert(0, "doc_id", f["doc_id"].array)
            yield out

    kind = docs.schema[id_col].dataType.simpleString()
    plain = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    counted = plain.mapInPandas(run, f"doc_id {kind}, " + ", ".join(f"{n} long" for n in names) + ", content_share double")
    failed = (F.col("n_words") < least_words) | (100 * F.col("n_repeat_words") > repeat_percent * F.col("n_words"))
    return counted.select("doc_id", *names, failed.alias("base_failed"), "content_share", (~failed & (F.col("content_share") >= least_content)).alias("kept"))
