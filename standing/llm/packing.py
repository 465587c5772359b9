"""Best-fit packing of tokenized documents into sequences by hierarchical residual packing.

Every partition packs its own pieces by best fit and emits the nearly full bins. Underfull bins travel on as
items of a merge tree: groups of partitions meet, pack again by best fit, emit, and so on up to one root.
Only bin numbers and lengths travel; texts are tokenized once, and no piece is dropped.

Best fit opens a bin only where no open one has room, so any two bins of one run hold more than a capacity together:
a group leaves at most one bin that is half full or less, and two bins that later share a sequence are never both
fuller than half. So over G groups no more than G underfull bins can ever be joined with others. A group sends its
G + 1 emptiest underfull bins on and emits the rest, which no merge could make fuller; that bound follows from the
number of groups alone and shrinks with every round.
"""

from __future__ import annotations

import json
import re
import sys
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ship_package, written

#: The split of byte-level BPE vocabularies of this family, a fixed value of their format.
BYTE_LEVEL_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Runs of white space that the faster library's pattern gives up on; its limit lies near a million.
_LONG_SPACE = re.compile(r"\s{100000}")
_ENCODERS: dict[str, "Encoder"] = {}


def default_tokenizer() -> str:
    from standing import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def byte_alphabet() -> dict[int, int]:
    """Byte to the code point that stands for it in byte-level vocabularies: printable ones for themselves, others from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    return {b: b for b in plain} | {b: 256 + i for i, b in enumerate(b for b in range(256) if b not in plain)}


class Encoder:
    """Token ids of texts as little-endian bytes of 32-bit numbers.

    A byte-level vocabulary whose ids rank its merges is run by the faster of the two public libraries, with the
    same ids; any other tokenizer file, a text that holds an added token's string, and one with a very long run of
    white space, by its own library.
    """

    def __init__(self, path: str) -> None:
        self.path, self._whole = path, None
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        pre = spec.get("pre_tokenizer") or {}
        model, bytes_of = spec["model"], {chr(c): b for b, c in byte_alphabet().items()}
        plain = model["type"] == "BPE" and pre.get("type") == "ByteLevel" and not pre.get("add_prefix_space") and pre.get("use_regex", True) and not spec.get("normalizer")
        self.added = [x["content"] for x in spec.get("added_tokens", [])]
        merged = [model["vocab"].get("".join(m if isinstance(m, list) else m.split(" ")), -1) for m in model["merges"]] if plain else []
        self.fast = None
        if plain and all(a < b for a, b in zip(merged, merged[1:], strict=False)):
            import tiktoken

            ranks = {bytes(bytes_of[c] for c in token): i for token, i in model["vocab"].items() if token not in self.added}
            self.fast = tiktoken.Encoding("ranked", pat_str=BYTE_LEVEL_PATTERN, mergeable_ranks=ranks, special_tokens={}).encode_ordinary

    @property
    def whole(self):
        """The file's own library, loaded only where it is needed: workers hold it in memory from then on."""
        if self._whole is None:
            from tokenizers import Tokenizer

            self._whole = Tokenizer.from_file(self.path)
        return self._whole

    def encode(self, text: str) -> bytes:
        if self.fast is None or any(x in text for x in self.added) or len(text) >= 100_000 and _LONG_SPACE.search(text):
            ids = self.whole.encode(text, add_special_tokens=False).ids
        else:
            ids = self.fast(text)
        made = array("I", ids)
        if sys.byteorder == "big":
            made.byteswap()
        return made.tobytes()


def encoder(path: str) -> Encoder:
    if path not in _ENCODERS:
        _ENCODERS[path] = Encoder(path)
    return _ENCODERS[path]


def cut(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of n ids: whole capacities, and what is left over first."""
    if n <= capacity:
        return [(0, n)]
    first = n % capacity
    return [(0, first)] * bool(first) + [(s, capacity) for s in range(first, n, capacity)]


def best_fit(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Best fit, longest first. Per item its bin and its offset there; per bin what is filled. Ties go by position."""
    order = np.argsort(-lengths, kind="stable")
    bins, offsets = np.empty(len(lengths), dtype=np.int64), np.empty(len(lengths), dtype=np.int64)
    filled: list[int] = []
    by_room: list[list[int]] = [[] for _ in range(capacity + 1)]
    rooms = 0  # bit r is set while some bin has room r
    for i, n in zip(order.tolist(), lengths[order].tolist(), strict=True):
        fits = rooms >> n
        if fits:
            room = n + (fits & -fits).bit_length() - 1
            b = by_room[room].pop()
            if not by_room[room]:
                rooms ^= 1 << room
        else:
            room, b = capacity, len(filled)
            filled.append(0)
        bins[i], offsets[i] = b, filled[b]
        filled[b] += n
        if room > n:
            by_room[room - n].append(b)
            rooms |= 1 << (room - n)
    return bins, offsets, np.asarray(filled, dtype=np.int64)


def _goes_on(filled: np.ndarray, capacity: int, slack: int, groups: int) -> np.ndarray:
    """Which bins travel on: the underfull ones, of more than groups + 1 the emptiest; the others can't be joined any more."""
    on = filled < capacity - slack
    if on.sum() > groups + 1:
        some = np.flatnonzero(on)
        on[:] = False
        on[some[np.argsort(filled[some], kind="stable")[: groups + 1]]] = True
    return on


def _merger(level: int, groups: int, capacity: int, slack: int):
    def merge(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("_bin", ignore_index=True)
        bins, offsets, filled = best_fit(frame["_fill"].to_numpy(), capacity)
        on = _goes_on(filled, capacity, slack, groups) if groups > 1 else np.zeros(len(filled), dtype=bool)
        group = int(key[0])
        return pd.DataFrame({"_bin": frame["_bin"], "_next": bins + ((level << 56) + (group << 32)), "_at2": offsets, "_group": group, "_fill": np.where(on, filled, 0)[bins]})

    return merge


def tokenized_pieces(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", capacity: int = 1024, end_id: int = 2, tokenizer: str | None = None) -> DataFrame:
    """A row per piece of each document's ids, end_id appended (null text: only end_id).

    Columns: doc_id, piece, start, length, ids_crc32. A text of any length is tokenized as a whole; an empty one is
    end_id only. A repeated row gives its pieces again; an empty table gives none; extra columns are not looked at.
    """
    ship_package(docs.sparkSession)
    path = tokenizer or default_tokenizer()
    end = np.array([end_id], dtype="<u4").tobytes()

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        encode = encoder(path).encode
        for frame in frames:
            at: list[int] = []
            rows: list[tuple[int, int, int, int]] = []
            for k, text in enumerate(frame["text"]):
                ids = encode(text) + end if text else end
                for p, (s, n) in enumerate(cut(len(ids) // 4, capacity)):
                    at.append(k)
                    rows.append((p, s, n, zlib.crc32(ids[4 * s : 4 * (s + n)])))
            out = pd.DataFrame(rows, columns=["piece", "start", "length", "ids_crc32"])
            out.insert(0, "doc_id", frame["doc_id"].array[at])
            yield out

    kind = docs.schema[id_col].dataType.simpleString()
    plain = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    return plain.mapInPandas(run, f"doc_id {kind}, piece int, start long, length long, ids_crc32 long")


def pack(pieces: DataFrame, *, capacity: int = 1024, slack: int = 4, fan_in: int = 8) -> DataFrame:
    """Add sequence_id and offset to pieces (column length, 1 to capacity), which must be a stored table.

    slack: a bin with no more room than this is emitted; fan_in: groups that meet in a merge round. Pieces of equal
    length go by their order in the table, repeated ones are pieces of their own, and an empty table gives none.
    """
    ship_package(pieces.sparkSession)
    own, groups, level = pieces.columns, max(1, pieces.rdd.getNumPartitions()), 0

    def first(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        held = [f for f in frames if len(f)]
        if not held:
            return
        part = TaskContext.get().partitionId()
        all_rows = pd.concat(held, ignore_index=True)
        bins, offsets, filled = best_fit(all_rows["length"].to_numpy(), capacity)
        all_rows["_bin"], all_rows["_at"], all_rows["_group"] = bins + (part << 32), offsets, part
        all_rows["_fill"] = np.where(_goes_on(filled, capacity, slack, groups), filled, 0)[bins]
        yield all_rows

    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in pieces.schema)
    laid = written(pieces.mapInPandas(first, f"{kinds}, _bin long, _at long, _group long, _fill long"), "packed")
    left = laid.where("_fill > 0 and _at = 0").select("_bin", "_group", "_fill")
    found: list[DataFrame] = []
    while True:
        level += 1
        groups = -(-groups // fan_in)
        merge = _merger(level, groups, capacity, slack)
        met = left.withColumn("_group", F.expr(f"_group div {fan_in}")).groupBy("_group").applyInPandas(merge, "_bin long, _next long, _at2 long, _group long, _fill long")
        met = written(met, f"merged{level}")
        found.append(met.select("_bin", "_next", "_at2"))
        if groups == 1:
            break
        left = met.where("_fill > 0 and _at2 = 0").select(F.col("_next").alias("_bin"), "_group", "_fill")
    # From the root down: where each bin of the first round has come to lie.
    ways = found[-1]
    for lower in reversed(found[:-1]):
        up = ways.select(F.col("_bin").alias("_mid"), F.col("_next").alias("_top"), F.col("_at2").alias("_more"))
        ways = lower.join(up, lower["_next"] == up["_mid"], "left").select("_bin", F.coalesce("_top", "_next").alias("_next"), (F.col("_at2") + F.coalesce("_more", F.lit(0))).alias("_at2"))
    ways = ways.withColumnRenamed("_bin", "_of")
    out = laid.join(ways, laid["_bin"] == ways["_of"], "left")
    return out.select(*own, F.coalesce("_next", "_bin").alias("sequence_id"), (F.col("_at") + F.coalesce("_at2", F.lit(0))).alias("offset"))


def pack_documents(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", capacity: int = 1024, end_id: int = 2, tokenizer: str | None = None, **how) -> DataFrame:
    """Tokenize, cut and pack whole documents: the columns of tokenized_pieces, which says what becomes of null, empty and long texts, with those of pack."""
    pieces = written(tokenized_pieces(docs, id_col=id_col, text_col=text_col, capacity=capacity, end_id=end_id, tokenizer=tokenizer), "pieces")
    return pack(pieces, capacity=capacity, **how)
