"""Secret scans through a trigram index.

Each rule's regular expression is parsed into a Boolean query over trigrams that every match must hold. The
documents of a block are indexed by the trigrams that occur in some query; the query's postings are intersected
and united, and only the candidates are verified by the regular expression. A rule of which no trigram is
mandatory scans every document. Regular expressions see whole texts; a null text counts as empty.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass
from hashlib import sha256

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import giving_back, ship_package

try:  # the parser moved into the package re
    from re import _parser as sre
except ImportError:  # pragma: no cover
    import sre_parse as sre


@dataclass(frozen=True)
class Rule:
    """kind: its name in spans; least: code points that group `of` of a match must have (0: the whole match)."""

    kind: str
    pattern: str
    any_case: bool = False
    of: int = 0
    least: int = 0

    def compiled(self) -> re.Pattern:
        return re.compile(self.pattern, re.ASCII | (re.IGNORECASE if self.any_case else 0))


BASE_RULES = (
    Rule("assign", r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", True, 2, 8),
    Rule("access", r"AKIA[A-Z0-9]+", least=16),
    Rule("hex", r"[0-9a-f]+", least=32),
)
MORE_RULES = (
    Rule("private_key", r"-----BEGIN (?:[A-Z]+ )*PRIVATE KEY-----[A-Za-z0-9+/=\s]+(?:-----END (?:[A-Z]+ )*PRIVATE KEY-----)?"),
    Rule("github", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("slack", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}"),
    Rule("google", r"AIza[A-Za-z0-9_-]{35}"),
    Rule("stripe", r"[sr]k_live_[A-Za-z0-9]{20,}"),
    Rule("url_login", r"[a-z][a-z0-9+]{1,15}://[^\s/:@]+:[^\s/:@]{3,}@[A-Za-z0-9.-]+"),
)
RULES = BASE_RULES + MORE_RULES

# Trigram queries: True (anything matches), ("and", parts), ("or", parts) or a trigram of folded bytes.
MAX_EXACT = 64


def _all(parts: list) -> object:
    kept = list(dict.fromkeys(p for p in parts if p is not True))
    return True if not kept else kept[0] if len(kept) == 1 else ("and", tuple(kept))


def _any(parts: list) -> object:
    kept = list(dict.fromkeys(parts))
    return True if not kept or True in kept else kept[0] if len(kept) == 1 else ("or", tuple(kept))


def _grams(words: set[bytes]) -> object:
    """What holds if a text has one of words."""
    return _any([_all([w[i : i + 3] for i in range(len(w) - 2)]) for w in sorted(words)])


def _fold(c: int) -> bytes:
    return chr(c).encode().lower()


def _walk(items, query: list) -> set[bytes] | None:
    """The strings that items can stand for, or None if they are too many. Adds to query what must hold besides."""
    exact: set[bytes] = {b""}

    def close() -> None:
        nonlocal exact
        query.append(_grams(exact))
        exact = {b""}

    for op, arg in items:
        name = str(op)
        found: set[bytes] | None = None
        if name == "LITERAL":
            found = {_fold(arg)}
        elif name == "IN" and not any(str(k) in ("NEGATE", "CATEGORY") for k, _ in arg):
            codes = [c for k, v in arg for c in ([v] if str(k) == "LITERAL" else range(v[0], v[1] + 1))]
            found = {_fold(c) for c in codes} if len(codes) <= 8 else None
        elif name == "SUBPATTERN":
            found = _walk(arg[3], query)
        elif name == "BRANCH":
            ways, words = [], set()
            for branch in arg[1]:
                own: list = []
                w = _walk(branch, own)
                ways.append(_all([*own, _grams(w) if w is not None else True]))
                words = None if words is None or w is None or own and _all(own) is not True else words | w
            if words is None:
                query.append(_any(ways))
            found = words
        elif name in ("MAX_REPEAT", "MIN_REPEAT", "POSSESSIVE_REPEAT"):
            low, high, what = arg
            own = []
            w = _walk(what, own)
            if low >= 1:
                query += own
            if (low, high) == (0, 1) and w is not None:
                found = {b""} | w
            elif low == high == 1:
                found = w
            elif low >= 1 and w is not None:
                joined = {b""}
                for _ in range(min(low, 8)):
                    joined = {a + b for a in joined for b in w}
                    if len(joined) > MAX_EXACT:
                        joined = set()
                        break
                if joined:
                    query.append(_grams(joined))
        elif name == "AT":
            found = {b""}
        if found is None or len(exact) * len(found) > MAX_EXACT:
            close()
            exact = found if found is not None and len(found) <= MAX_EXACT else {b""}
            if found is None:
                # strings before and after an unknown part don't touch
                continue
        else:
            exact = {a + b for a in exact for b in found}
    return exact if not any(q is not True for q in query) and len(items) and exact != {b""} and _only_known(items) else (close() or None)


def _only_known(items) -> bool:
    """Whether every item stands for few strings, so that the whole is one of them."""
    for op, arg in items:
        name = str(op)
        if name in ("LITERAL", "AT"):
            continue
        if name == "IN" and not any(str(k) in ("NEGATE", "CATEGORY") for k, _ in arg) and sum(1 if str(k) == "LITERAL" else v[1] - v[0] + 1 for k, v in arg) <= 8:
            continue
        if name == "SUBPATTERN" and _only_known(arg[3]):
            continue
        if name == "BRANCH" and all(_only_known(b) for b in arg[1]):
            continue
        if name in ("MAX_REPEAT", "MIN_REPEAT") and arg[0] in (0, 1) and arg[1] == 1 and _only_known(arg[2]):
            continue
        return False
    return True


def trigram_query(pattern: str, flags: int = re.ASCII) -> object:
    """The Boolean query over folded trigrams that each match of pattern meets; True if it has no mandatory trigram."""
    query: list = []
    words = _walk(sre.parse(pattern, flags & ~re.IGNORECASE), query)
    if words is not None:
        query.append(_grams(words))
    return _all(query)


def trigrams_of(query: object) -> set[bytes]:
    return set() if query is True else {query} if isinstance(query, bytes) else set().union(*map(trigrams_of, query[1]))


class TrigramIndex:
    """Postings of the trigrams of interest over a block of texts."""

    def __init__(self, interest: set[bytes]) -> None:
        self.of = {int.from_bytes(t, "big"): t for t in interest}
        self.codes = np.array(sorted(self.of), dtype=np.uint32)
        self.heads = np.zeros(1 << 16, dtype=bool)  # by the first two bytes
        self.heads[self.codes >> 8] = True
        self.n, self.postings = 0, {}

    def fill(self, texts: list[bytes], step: int = 1 << 18) -> None:
        """Index texts; bytes are read in runs of step, so that long texts need no more memory."""
        self.n = len(texts)
        starts = np.concatenate([[0], np.cumsum([len(t) + 2 for t in texts])])  # two zero bytes keep texts apart
        whole = b"\0\0".join(texts).lower()
        codes, docs = [], []
        data = np.frombuffer(whole, dtype=np.uint8)
        for at in range(0, max(0, len(data) - 2), step):
            part = data[at : at + step + 2]
            if len(part) < 3:
                break
            head = (part[:-2].astype(np.uint16) << 8) | part[1:-1]
            hit = np.flatnonzero(self.heads[head])
            code = (head[hit].astype(np.uint32) << 8) | part[hit + 2]
            same = self.codes[np.minimum(np.searchsorted(self.codes, code), len(self.codes) - 1)] == code
            codes.append(code[same])
            docs.append(np.searchsorted(starts, hit[same] + at, side="right") - 1)
        self.postings = {}
        if codes:
            code, doc = np.concatenate(codes), np.concatenate(docs)
            order = np.lexsort((doc, code))
            code, doc = code[order], doc[order]
            ends = np.flatnonzero(np.diff(code, append=np.uint32(0xFFFFFFFF)))
            begin = 0
            for e in ends.tolist():
                self.postings[self.of[int(code[e])]] = np.unique(doc[begin : e + 1])
                begin = e + 1

    def candidates(self, query: object) -> np.ndarray:
        if query is True:
            return np.arange(self.n)
        if isinstance(query, bytes):
            return self.postings.get(query, np.empty(0, dtype=np.int64))
        found = None
        for part in query[1]:
            own = self.candidates(part)
            if found is None:
                found = own
            elif query[0] == "and":
                found = np.intersect1d(found, own, assume_unique=True)
            else:
                found = np.union1d(found, own)
            if query[0] == "and" and not len(found):
                break
        return found


def matches(rule: Rule, pattern: re.Pattern, text: str) -> list[tuple[int, int]]:
    """Spans of the leftmost non-overlapping matches in code points; matches that are too short drop out."""
    return [m.span() for m in pattern.finditer(text) if m.end(rule.of) - m.start(rule.of) >= rule.least]


def _fast(rule: Rule) -> re.Pattern:
    """The same matches with less work: a maximal run of one class, of some length."""
    if m := re.fullmatch(r"(\[[^\]]+\])\+", rule.pattern):
        return re.compile(f"{m[1]}{{{max(1, rule.least)},}}", re.ASCII)
    return rule.compiled()


def blocks(texts: list[str], most: int) -> Iterator[range]:
    """Places of texts in runs of `most` code points or fewer; a longer text is a run of its own."""
    begin, held = 0, 0
    for i, t in enumerate(texts):
        if i > begin and held + len(t) > most:
            yield range(begin, i)
            begin, held = i, 0
        held += len(t)
    if begin < len(texts):
        yield range(begin, len(texts))


def scan(texts: list[str | None], rules: tuple[Rule, ...] = RULES, most: int = 1 << 18) -> list[list[tuple[int, int, int]]]:
    """Per text its spans (start, place of the rule, end), in that order, found through the index.

    Whole texts are indexed in blocks of most code points, so what is held besides them doesn't grow with their number.
    """
    texts = ["" if t is None else t for t in texts]
    queries = [trigram_query(r.pattern, re.ASCII | (re.IGNORECASE if r.any_case else 0)) for r in rules]
    patterns = [_fast(r) for r in rules]
    index = TrigramIndex(set().union(*map(trigrams_of, queries)))
    found: list[list[tuple[int, int, int]]] = [[] for _ in texts]
    for block in blocks(texts, most):
        index.fill([texts[i].encode("utf-8", "surrogatepass") for i in block])
        for k, (rule, pattern, query) in enumerate(zip(rules, patterns, queries, strict=True)):
            for at in index.candidates(query).tolist():
                i = block[at]
                if spans := matches(rule, pattern, texts[i]):
                    found[i] += [(s, k, e) for s, e in spans]
    return [sorted(x) for x in found]


def redact(text: str, spans: list[tuple[int, int, int]], mark: str = "[SECRET]") -> str:
    """text with its spans, which may overlap, replaced by mark."""
    out, at = [], 0
    for s, _, e in spans:
        if s >= at:
            out += [text[at:s], mark]
        at = max(at, e)
    return "".join([*out, text[at:]])


def find_secrets(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", rules: tuple[Rule, ...] = RULES, base: tuple[str, ...] = ("assign", "access", "hex"), with_text: bool = False) -> DataFrame:
    """A row per row of docs: id, the spans of each base kind counted, the digest of base spans, all spans.

    with_text adds `redacted`, the text with all spans masked (null stays null). A null or empty text has no spans, a
    text of any length is scanned whole. Repeated rows give repeated rows, an empty table gives none, extra columns
    are not looked at.
    """
    ship_package(docs.sparkSession)
    names = [r.kind for r in rules]

    @giving_back
    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            texts = [None if not isinstance(t, str) else t for t in frame["text"]]
            rows, masked = [], []
            for text, spans in zip(texts, scan(texts, rules), strict=True):
                named = [f"{names[k]}:{s}:{e}" for s, k, e in spans]
                own = [x for x, (_, k, _) in zip(named, spans, strict=True) if names[k] in base]
                counts = [sum(names[k] == b for _, k, _ in spans) for b in base]
                rows.append((*counts, sha256(",".join(own).encode()).hexdigest(), ",".join(named)))
                if with_text:
                    masked.append(redact(text, spans) if text and spans else text)
            out = pd.DataFrame(rows, columns=[*(f"n_{b}" for b in base), "base_sha256", "spans"])
            out.insert(0, "doc_id", frame["doc_id"].array)
            if with_text:
                out["redacted"] = pd.Series(masked, dtype=object, index=out.index)
            yield out

    kind = docs.schema[id_col].dataType.simpleString()
    counts = ", ".join(f"n_{b} long" for b in base)
    plain = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    return plain.mapInPandas(run, f"doc_id {kind}, {counts}, base_sha256 string, spans string" + ", redacted string" * with_text)


def masked(docs: DataFrame, *, text_col: str = "text", length_col: str = "n_chars", rules: tuple[Rule, ...] = RULES, mark: str = "[SECRET]") -> DataFrame:
    """docs with secrets of its text masked and, where it has length_col, that column set to the new length of changed texts.

    Null texts stay null and null lengths of unchanged texts too; empty and very long texts are scanned whole; repeated
    rows, extra columns and empty tables pass as they are. Python sees texts only, all else stays in the JVM.
    """
    ship_package(docs.sparkSession)

    @F.pandas_udf("string")
    @giving_back
    def clean(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for texts in batches:
            own = [t if isinstance(t, str) else None for t in texts]
            yield pd.Series([redact(t, spans, mark) if spans else None for t, spans in zip(own, scan(own, rules), strict=True)], dtype=object)

    name = "_clean"
    while name in docs.columns:
        name += "_"
    # Python gives back masked texts only; of all others the JVM has the text.
    changed = docs.withColumn(name, clean(F.col(text_col)))
    columns = {text_col: F.coalesce(F.col(name), F.col(text_col))}
    if length_col in docs.columns:
        columns[length_col] = F.when(F.col(name) != F.col(text_col), F.length(name).cast(docs.schema[length_col].dataType)).otherwise(F.col(length_col))
    return changed.select(*[columns.get(c, F.col(c)).alias(c) for c in docs.columns])
