"""SimHash near-duplicates with a Gray-order hierarchical index.

Fingerprints are cut into blocks. Two that differ in at most `radius` bits agree in at least blocks - radius
blocks, so every such pair meets in the bucket of some choice of that many blocks: nothing is lost. Distinct
fingerprints only are dealt to buckets. In a task the fingerprints of its buckets are sorted by bucket and Gray
rank; neighbours in that order form nodes whose common bits are masked out as the node's pattern, nodes form
higher nodes, and so on. A search goes down level by level, adding up the differences from the patterns that it
passes, and leaves a whole group once they exceed the radius or once the group is already joined with the query.
A task emits links that span its groups, never all pairs; linked fingerprints are joined over tasks by
alternating minimum propagation and pointer jumping on tables.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import dealt_join, drop_at_end, giving_back, remove, ship_package, utf8, work_path, written

SEED = 42
BITS = 64
#: Tasks that the links of one fingerprint are dealt over.
SALTS = 8
_BYTE_BITS = ((np.arange(256)[:, None] >> np.arange(8)) & 1).astype(np.int64)


def fingerprint(text: str | None, width: int = 4) -> int:
    """A bit is 1 if set in over half the hashes of the text's shingles of width words; 0 of a text without words."""
    words = utf8(text).lower().split()
    if not words:
        return 0
    whole, h = b" ".join(words), xxhash.xxh64_intdigest
    if len(words) <= width:
        return h(whole, SEED)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words))) + np.arange(len(words))
    starts = np.concatenate([[0], ends[:-1] + 1])
    hashes = np.fromiter((h(whole[s:e], SEED) for s, e in zip(starts.tolist(), ends[width - 1 :].tolist(), strict=False)), np.uint64, len(words) - width + 1)
    octets = hashes.astype("<u8").view(np.uint8).reshape(-1, 8)
    n, out = len(hashes), 0
    for k in range(8):
        ones = np.bincount(octets[:, k], minlength=256) @ _BYTE_BITS
        out |= int(np.packbits(2 * ones > n, bitorder="little")[0]) << (8 * k)
    return out


def gray_rank(x: np.ndarray) -> np.ndarray:
    """Place of a code word in the reflected Gray order."""
    x = x.copy()
    for s in (1, 2, 4, 8, 16, 32):
        x ^= x >> np.uint64(s)
    return x


def find(parent: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Roots of x, with the way to them shortened."""
    at = parent[x]
    while True:
        up = parent[at]
        if (up == at).all():
            parent[x] = at
            return at
        at = up


def unite(parent: np.ndarray, a: np.ndarray, b: np.ndarray) -> None:
    """Join the sets of a[i] and b[i] for all i; the smallest member stays the root."""
    while len(a):
        ra, rb = find(parent, a), find(parent, b)
        apart = ra != rb
        if not apart.any():
            return
        a, b, ra, rb = a[apart], b[apart], ra[apart], rb[apart]
        np.minimum.at(parent, np.maximum(ra, rb), np.minimum(ra, rb))


class GrayIndex:
    """Nodes over fingerprints that are sorted by bucket and Gray rank. Level 0 has the fingerprints themselves.

    A node's pattern holds the bits that all its members agree in; its mask, those of them that its parent's
    pattern does not hold already. So each bit is compared once on a way down.
    """

    def __init__(self, prints: np.ndarray, bucket: np.ndarray, fan: int = 8) -> None:
        self.levels: list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]] = []
        first, last = np.arange(len(prints)), np.arange(1, len(prints) + 1)
        pattern, agree, of = prints, np.full(len(prints), ~np.uint64(0)), bucket
        masks, spans, patterns = [agree], [(first, last)], [pattern]
        while True:
            # Runs of at most fan nodes of one bucket.
            new = np.flatnonzero(np.concatenate([[True], of[1:] != of[:-1]]))
            place = np.arange(len(of)) - np.repeat(new, np.diff(np.append(new, len(of))))
            heads = np.flatnonzero(place % fan == 0)
            if len(heads) == len(of):
                break
            ends = np.append(heads[1:], len(of))
            same = np.bitwise_and.reduceat(agree, heads)
            unlike = np.bitwise_or.reduceat(pattern ^ np.repeat(pattern[heads], ends - heads), heads)
            same &= ~unlike
            spans.append((heads, ends))
            pattern, agree, of = pattern[heads] & same, same, of[heads]
            masks.append(agree)
            patterns.append(pattern)
        for k, (span, full, pat) in enumerate(zip(spans, masks, patterns, strict=True)):
            own = full
            if k + 1 < len(masks):
                heads, ends = spans[k + 1]
                own = full & ~np.repeat(masks[k + 1], ends - heads)
            self.levels.append((*span, pat, own))
        self.top_bucket = of

    def search(self, queries: np.ndarray, asked: np.ndarray, radius: int, done=None) -> tuple[np.ndarray, np.ndarray]:
        """Pairs (place in queries, fingerprint's place) within radius in the bucket asked for.

        done(places, level, nodes) tells which of those need not be looked at any further.
        """
        lo, hi = np.searchsorted(self.top_bucket, asked, "left"), np.searchsorted(self.top_bucket, asked, "right")
        q = np.repeat(np.arange(len(queries)), hi - lo)
        node = np.arange(len(q)) - np.repeat(np.cumsum(hi - lo) - (hi - lo), hi - lo) + np.repeat(lo, hi - lo)
        gone = np.zeros(len(q), dtype=np.int64)
        for level in range(len(self.levels) - 1, -1, -1):
            heads, ends, pattern, mask = self.levels[level]
            gone = gone + np.bitwise_count((queries[q] ^ pattern[node]) & mask[node])
            keep = gone <= radius
            if done is not None:
                keep &= ~done(q, level, node)
            q, node, gone = q[keep], node[keep], gone[keep]
            if not level:
                return q, node
            n = ends[node] - heads[node]
            node = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(heads[node], n)
            q, gone = np.repeat(q, n), np.repeat(gone, n)
        return q, node


def spanning_links(prints: np.ndarray, bucket: np.ndarray, radius: int, step: int = 2048) -> np.ndarray:
    """For each fingerprint a fingerprint of its linked set within its bucket: the whole bucket's links, reduced to a forest.

    Inputs are sorted by bucket and Gray rank. Returns the place of the set's root for every place.
    """
    n = len(prints)
    parent = np.arange(n)
    near = np.flatnonzero((bucket[1:] == bucket[:-1]) & (np.bitwise_count(prints[1:] ^ prints[:-1]) <= radius))
    unite(parent, near, near + 1)
    index = GrayIndex(prints, bucket)
    # Of buckets with two fingerprints the neighbours above were all; only larger ones need a search.
    heads = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]]))
    sizes = np.diff(np.append(heads, n))
    ask = np.flatnonzero(np.repeat(sizes, sizes) > 2)
    for at in range(0, len(ask), step):
        some = ask[at : at + step]
        roots = find(parent, np.arange(n))
        whole = [roots]  # per level the one set that all members of a node are in, or -1
        for heads, ends, _, _ in index.levels[1:]:
            low, high = np.minimum.reduceat(whole[-1], heads), np.maximum.reduceat(whole[-1], heads)
            whole.append(np.where(low == high, low, -1))
        q, hit = index.search(prints[some], bucket[some], radius, lambda q, level, node, some=some, whole=whole, roots=roots: whole[level][node] == roots[some[q]])
        unite(parent, some[q], hit)
    return find(parent, np.arange(n))


def block_choices(radius: int, blocks: int) -> tuple[list[int], list[tuple[int, ...]]]:
    """Masks of the blocks, and the choices of blocks - radius of them of which one at least agrees."""
    cuts = [round(k * BITS / blocks) for k in range(blocks + 1)]
    masks = [((1 << b) - 1) ^ ((1 << a) - 1) for a, b in zip(cuts, cuts[1:], strict=False)]
    return masks, list(combinations(range(blocks), blocks - radius))


def fingerprints(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", width: int = 4) -> DataFrame:
    """doc_id and print (a signed 64-bit number) of whole texts."""
    ship_package(docs.sparkSession)

    @giving_back
    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            made = np.fromiter((fingerprint(t, width) for t in frame["text"]), np.uint64, len(frame))
            yield pd.DataFrame({"doc_id": frame["doc_id"].array, "print": made.view(np.int64)})

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInPandas(run, f"doc_id {kind}, print long")


def finer_masks(mask: int, radius: int, blocks: int) -> list[int]:
    """A bucket's mask with further bits: those that it leaves out are cut into blocks again, and pairs within radius agree in one of these masks too."""
    rest = [b for b in range(BITS) if not mask >> b & 1]
    cuts = [round(k * len(rest) / blocks) for k in range(blocks + 1)]
    parts = [sum(1 << b for b in rest[a:z]) for a, z in zip(cuts, cuts[1:], strict=False)]
    return [mask | sum(parts[b] for b in c) for c in combinations(range(blocks), blocks - radius)]


def _signed(mask: int) -> int:
    return mask - (1 << 64) if mask >> 63 else mask


def dealt_prints(prints: DataFrame, *, radius: int, blocks: int, most: int) -> DataFrame:
    """print, c, v: each distinct fingerprint in its bucket of every choice of blocks.

    Buckets with more than `most` fingerprints and more than a ten-thousandth of all rows, so fewer than ten thousand
    of them, are dealt anew by masks with further bits: no task holds a crowd whole.
    """
    masks, choices = block_choices(radius, blocks)
    kept = [sum(masks[b] for b in c) for c in choices]
    keys = F.array(*[F.struct(F.lit(k).alias("c"), F.col("print").bitwiseAND(F.lit(_signed(m))).alias("v")) for k, m in enumerate(kept)])
    own = prints.select("print").distinct()
    dealt = own.select("print", F.explode(keys).alias("k")).select("print", "k.c", "k.v")
    limit = max(most, len(kept) * own.count() // 10_000)
    hot = written(dealt.groupBy("c", "v").count().where(F.col("count") > limit).select(F.col("c").alias("hc"), F.col("v").alias("hv"), F.lit(True).alias("hot")), "crowded-buckets")
    if hot.isEmpty():
        return dealt
    marked = dealt.join(F.broadcast(hot), (dealt["c"] == hot["hc"]) & (dealt["v"] == hot["hv"]), "left").drop("hc", "hv")
    finer = [(k, len(kept) * (k + 1) + j, _signed(m)) for k, mask in enumerate(kept) for j, m in enumerate(finer_masks(mask, radius, blocks))]
    further = prints.sparkSession.createDataFrame(finer, "of int, c2 int, mask long")  # as many rows as choices squared
    anew = marked.where("hot").join(F.broadcast(further), F.col("c") == F.col("of")).select("print", F.col("c2").alias("c"), F.col("print").bitwiseAND(F.col("mask")).alias("v"))
    return marked.where("hot is null").select("print", "c", "v").union(anew)


def print_links(prints: DataFrame, *, radius: int = 4, blocks: int = 6, most: int = 1_000_000) -> DataFrame:
    """Links (a, b) between distinct fingerprints whose closure is the closure of all pairs within radius."""
    ship_package(prints.sparkSession)
    dealt = dealt_prints(prints, radius=radius, blocks=blocks, most=most)
    # A bucket lies in one partition. Ordering by bucket lets a task hold one partition's run of buckets at a time.
    dealt = dealt.repartition("c", "v").sortWithinPartitions("c", "v")

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[pd.DataFrame] = []
        for frame in frames:
            if not len(frame):
                continue
            c, v = frame["c"].to_numpy(), frame["v"].to_numpy()
            cut = len(frame) - int(np.argmin(((c == c[-1]) & (v == v[-1]))[::-1])) if not ((c == c[0]) & (v == v[0])).all() else 0
            held.append(frame.iloc[:cut])
            if cut:
                yield links(held)
                held = []
            held.append(frame.iloc[cut:])
        if held:
            yield links(held)

    def links(held: list[pd.DataFrame]) -> pd.DataFrame:
        frame = pd.concat(held, ignore_index=True)
        p = frame["print"].to_numpy().view(np.uint64)
        c, v = frame["c"].to_numpy(), frame["v"].to_numpy()
        order = np.lexsort((gray_rank(p), v, c))
        p, c, v = p[order], c[order], v[order]
        bucket = np.cumsum(np.concatenate([[0], (c[1:] != c[:-1]) | (v[1:] != v[:-1])])) if len(p) else np.empty(0, dtype=np.int64)
        if not len(p):
            return pd.DataFrame({"a": np.empty(0, np.int64), "b": np.empty(0, np.int64)})
        sizes = np.bincount(bucket)
        more = sizes[bucket] > 1
        p, bucket = p[more], bucket[more]
        if not len(p):
            return pd.DataFrame({"a": np.empty(0, np.int64), "b": np.empty(0, np.int64)})
        root = spanning_links(p, bucket, radius)
        tied = root != np.arange(len(p))
        return pd.DataFrame({"a": p[tied].view(np.int64), "b": p[root[tied]].view(np.int64)})

    return dealt.mapInPandas(run, "a long, b long").distinct()


def closure(links: DataFrame, *, a: str = "a", b: str = "b", rounds: int = 60) -> DataFrame:
    """(member, root): the least member reachable from each member of links. Tables in the shared folder carry the rounds.

    Each round turns links into stars of least neighbours: every member points to the least among itself and its
    neighbours, and larger neighbours are joined with that one; it ends when a round changes nothing.
    """
    spark = links.sparkSession
    path = work_path(spark, "links")
    deal = lambda df, by: df.withColumn("salt", F.pmod(F.xxhash64(by), F.lit(SALTS)).cast("int"))  # noqa: E731  # a hub's links go to several tasks
    each = lambda df: df.withColumn("of", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    links.select(F.col(a).alias("u"), F.col(b).alias("v")).where("u <> v").write.parquet(path)
    for _ in range(rounds):
        edges = spark.read.schema("u long, v long").parquet(path)
        # Towards smaller ones: from every member to its least smaller neighbour.
        low = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
        small = low.groupBy("u").agg(F.min("v").alias("m")).withColumnRenamed("u", "w")
        step1 = deal(low, "v").join(each(small), (F.col("u") == F.col("w")) & (F.col("salt") == F.col("of"))).select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        # Towards larger ones: larger neighbours of a member join its least neighbour.
        both = step1.union(step1.select("v", "u"))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("w"), F.least("u", "m").alias("m"))
        over = both.where("v > u")
        step2 = deal(over, "v").join(each(least), (F.col("u") == F.col("w")) & (F.col("salt") == F.col("of"))).select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        there = work_path(spark, "links")
        step2.write.parquet(there)
        after = spark.read.schema("u long, v long").parquet(there)
        # Done once every link ends in a root: no end of a link begins another one, and each begins one only.
        ends = after.select(F.col("v").alias("x")).distinct().join(after.select(F.col("u").alias("x")), "x", "left_semi")
        twice = after.groupBy("u").count().where("count > 1").select(F.col("u").alias("x"))
        done = ends.union(twice).isEmpty()
        remove(spark, path)
        path = there
        if done:
            drop_at_end(spark, path)
            return after.select(F.col("u").alias("member"), F.col("v").alias("root"))
    raise RuntimeError(f"links are not closed after {rounds} rounds")


def near_duplicates(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", width: int = 4, radius: int = 4, blocks: int = 6) -> DataFrame:
    """A row per row of docs: doc_id, fingerprint (16 hexadecimal digits), component_id (the smallest doc_id reachable).

    A null or empty text has fingerprint zero and links like any other. A null doc_id never names a component.
    Repeated rows and equal ids stay as they are; extra columns are not looked at.
    """
    own = written(fingerprints(docs, id_col=id_col, text_col=text_col, width=width), "prints")
    first = written(own.groupBy("print").agg(F.min("doc_id").alias("least"), F.count("*").alias("n")), "distinct")
    ways = closure(print_links(first, radius=radius, blocks=blocks))
    # Copies share a fingerprint, so only distinct ones meet here; of each set the least document is its name.
    named = first.join(ways.withColumnRenamed("member", "print"), "print", "left").withColumn("root", F.coalesce("root", "print"))
    least = named.groupBy("root").agg(F.min("least").alias("component_id"))
    # A set of very many fingerprints has one name: its fingerprints are dealt over tasks.
    dealt = named.withColumn("salt", F.pmod(F.xxhash64("print"), F.lit(SALTS)).cast("int"))
    each = least.select(F.col("root").alias("of_root"), "component_id", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("of"))
    names = dealt.join(each, (F.col("root") == F.col("of_root")) & (F.col("salt") == F.col("of"))).select("print", "n", "component_id")
    found = dealt_join(own, written(names, "names"), ["print"], ["component_id"], count="n", by="doc_id")
    return found.select("doc_id", F.lpad(F.lower(F.hex("print")), 16, "0").alias("fingerprint"), "component_id")
