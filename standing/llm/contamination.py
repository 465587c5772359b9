"""Benchmark decontamination by winnowing, in DataFrame operations only.

Of each run of `run` consecutive k-grams the least hash is kept as a fingerprint, of benchmark items and of
documents alike. A passage of k + run - 1 words shared by both keeps the same fingerprint on both sides, so no
shared window of that length is missed. Documents that share a fingerprint with an item are read again; each
place where the fingerprint's k-gram stands is extended to all windows that hold it, and those equal to a window of
an item, word by word, are hits; hits that touch are one span. A window of items is one row with the ids of all items
that have it, so a passage repeated on both sides makes no more rows than it has places in documents. Items shorter
than a window are windows of their own length and are looked up by the hash of that many words.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import dealt_join, written

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: What stands between words: all of ASCII but digits and letters.
BREAKS = "".join(c for c in map(chr, range(128)) if not c.isalnum())


def words_of(text: Column) -> Column:
    """Words of digits, small letters and everything beyond ASCII, after lowering A to Z. Null has none."""
    return F.filter(F.split(F.translate(F.coalesce(text, F.lit("")), UPPER + BREAKS, LOWER + " " * len(BREAKS)), " "), lambda w: w != "")


def gram_hashes(words: str, k: int) -> str:
    """SQL of the hashes of all runs of k words, in order."""
    further = "".join(f", get({words}, j + {i})" for i in range(1, k))
    return f"transform(slice({words}, 1, greatest(size({words}) - {k - 1}, 0)), (w0, j) -> xxhash64(w0{further}))"


def winnowed(grams: str, run: int) -> str:
    """SQL of the distinct least hashes of all runs of run hashes; fewer hashes are one run."""
    least = ", ".join(["h", *(f"get({grams}, i + {j})" for j in range(1, run))])  # least passes over the nulls beyond the end
    return f"array_distinct(transform(slice({grams}, 1, greatest(size({grams}) - {run - 1}, 1)), (h, i) -> {f'least({least})' if run > 1 else 'h'}))"


def decontaminate(docs: DataFrame, items: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", window: int = 10, k: int = 5) -> DataFrame:
    """A row per row of docs: doc_id, n_words, n_hit, n_items, items_sha256, contaminated.

    n_hit counts words inside any occurrence of a window of an item; n_items the distinct ids of such items. A
    null item id is in no list, but its words are hit. Repeated rows and equal doc_ids with other texts are each
    judged by their own text. Items may be of any number: their fingerprints are stored tables, which Spark
    broadcasts only below its own size limit.
    """
    run, reach = window - k + 1, window - k
    shown = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("t"))
    # Equal texts have equal results: the text's hashes stand for the text, so repeated rows do no harm.
    keyed = shown.withColumn("h1", F.xxhash64("t")).withColumn("h2", F.xxhash64(F.lit(1), "t"))
    item_words = items.select(F.col(item_col).cast("string").alias("item"), words_of(F.col(item_text_col)).alias("iw")).where("size(iw) > 0")
    long_items, short_items = item_words.where(f"size(iw) >= {window}"), item_words.where(f"size(iw) < {window}")

    # Fingerprints of long items; of short items the hash of all their words.
    grams = long_items.withColumn("g", F.expr(gram_hashes("iw", k)))
    prints = grams.select(F.explode(F.expr(winnowed("g", run))).alias("h"))
    by_length = [f"when {n} then element_at({gram_hashes('iw', n)}, 1)" for n in range(1, window)]
    short = written(short_items.select("item", "iw", F.size("iw").alias("n"), F.expr(f"case size(iw) {' '.join(by_length)} end").alias("h")), "short-items")
    lengths = sorted(r[0] for r in short.select("n").distinct().collect())  # at most window - 1 numbers
    wanted = written(prints.union(short.select("h")).distinct(), "item-prints")
    # All windows of items, each once with the ids that have it. Long and short ones are looked up alike.
    wide = long_items.select("item", F.explode(F.expr(f"transform(sequence(1, size(iw) - {window - 1}), i -> slice(iw, i, {window}))")).alias("ws")).union(short.select("item", "iw"))
    windows = written(wide.groupBy("ws").agg(F.collect_set("item").alias("ids")), "item-windows")

    # One pass over all texts: a row of each document's own, and one for each fingerprint that it shares with an item.
    worded = keyed.select("doc_id", "h1", "h2", words_of(F.col("t")).alias("w")).withColumn("g", F.expr(gram_hashes("w", k)))
    sets = ", ".join([winnowed("g", run)] + [f"array_distinct({gram_hashes('w', n)})" for n in lengths])
    probes = worded.select("doc_id", "h1", "h2", F.size("w").cast("long").alias("n_words"), F.explode(F.expr(f"concat(array(struct(true as own, h1 as h)), transform(concat({sets}), h -> struct(false as own, h as h)))")).alias("p"))
    probes = probes.select("doc_id", "h1", "h2", "n_words", "p.own", "p.h")
    probed = written(probes.join(wanted.withColumn("shared", F.lit(True)), "h", "left").where("own or shared").drop("shared"), "probed-texts")
    counted = probed.where("own").select("doc_id", "h1", "h2", "n_words")
    # Texts with shared fingerprints are read again; of equal ones the row with the least id.
    found = written(probed.where("not own").groupBy("h1", "h2").agg(F.collect_set("h").alias("hs"), F.min("doc_id").alias("least")).select(F.col("h1").alias("f1"), F.col("h2").alias("f2"), "hs", "least"), "shared-prints")
    again = keyed.join(found, (keyed["h1"] == found["f1"]) & (keyed["h2"] == found["f2"]) & keyed["doc_id"].eqNullSafe(found["least"]))
    again = written(again.select("h1", "h2", "hs", words_of(F.col("t")).alias("w")), "shared-texts")

    # Each place of a shared fingerprint is extended to the windows that hold it; equal windows of items are hits.
    def places(n: int) -> str:
        return f"filter(transform({gram_hashes('w', n)}, (h, i) -> if(array_contains(hs, h), i, null)), i -> i is not null)"

    starts = f"array_distinct(flatten(transform({places(k)}, i -> sequence(greatest(i - {reach}, 0), i))))"
    spots = again.select("h1", "h2", "w", F.explode(F.expr(starts)).alias("s")).select("h1", "h2", "s", F.expr(f"slice(w, s + 1, {window})").alias("dw")).where(f"size(dw) = {window}")
    for n in lengths:
        spots = spots.union(again.select("h1", "h2", "w", F.explode(F.expr(places(n))).alias("s")).select("h1", "h2", "s", F.expr(f"slice(w, s + 1, {n})").alias("dw")))
    # A passage that many texts share has one row in windows: with the number of its places the join deals them over tasks.
    probed = written(spots, "spots")
    places_of = probed.groupBy("dw").agg(F.count("*").alias("n"))
    known = written(windows.join(places_of, windows["ws"] == places_of["dw"]).select("dw", "ids", "n"), "known-windows")
    hits = dealt_join(probed, known, ["dw"], ["ids"], count="n", by="h1").where("ids is not null")
    spans = hits.select("h1", "h2", F.col("s").cast("int").alias("s"), (F.col("s") + F.size("dw")).cast("int").alias("e"), "ids")
    # Words inside any span: spans of one text are joined where they touch, in order of their start.
    covered = spans.groupBy("h1", "h2").agg(F.array_sort(F.collect_set(F.struct("s", "e"))).alias("ss"))
    cover = F.expr("aggregate(ss, struct(0 as n, 0 as upto), (a, x) -> struct(a.n + greatest(x.e - greatest(x.s, a.upto), 0) as n, greatest(a.upto, x.e) as upto), a -> a.n)")
    named = spans.select("h1", "h2", F.explode("ids").alias("item")).groupBy("h1", "h2").agg(F.array_sort(F.collect_set("item")).alias("ids"))
    # With null ids in no list, a text may have hits and no names.
    copies = counted.groupBy("h1", "h2").agg(F.count("*").alias("copies"))
    judged = covered.select("h1", "h2", cover.cast("long").alias("n_hit")).join(named, ["h1", "h2"], "left")
    judged = written(judged.join(copies, ["h1", "h2"]), "judged-texts")
    out = dealt_join(counted, judged, ["h1", "h2"], ["n_hit", "ids"], count="copies", by="doc_id")
    ids = F.coalesce("ids", F.array().cast("array<string>"))
    return out.select(
        "doc_id", "n_words", F.coalesce("n_hit", F.lit(0).cast("long")).alias("n_hit"), F.size(ids).cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", ids), 256).alias("items_sha256"), (F.coalesce("n_hit", F.lit(0)) > 0).alias("contaminated"),
    )
