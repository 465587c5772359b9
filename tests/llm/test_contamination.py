import re
from hashlib import sha256

import pytest
from fixtures import clashing, documents, odd_texts, words
import random

from standing.llm.contamination import decontaminate


def words_of(text):
    t = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", t)


def brute(text, items, window):
    w, hit, found = words_of(text), set(), set()
    for item, t in items:
        iw = words_of(t)
        n = min(window, len(iw))
        if not n:
            continue
        for g in {tuple(iw[i : i + n]) for i in range(len(iw) - n + 1)}:
            for i in range(len(w) - n + 1):
                if tuple(w[i : i + n]) == g:
                    hit |= set(range(i, i + n))
                    if item is not None:
                        found.add(str(item))
    return len(w), len(hit), len(found), sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit)


def cases():
    rng = random.Random(5)
    items = [(1, words(rng, 40)), (12, words(rng, 10)), (3, words(rng, 9)), (20, "lone"), (5, None), (6, "--"), (7, "ab ab ab ab ab ab ab ab ab ab ab ab"), (1, words(rng, 15)), (None, words(rng, 12)), (8, "two words")]
    passage = items[0][1].split(" ")
    texts = [
        *odd_texts(), "intro " + " ".join(passage[5:15]) + " outro", " ".join(passage[5:14]), items[1][1].upper().replace(" ", ", "), "x " + items[2][1] + " y " + items[2][1], "so lone here", "ab " * 9, "ab " * 30, items[7][1], items[8][1],
        " ".join(passage[:20]) + " gap " + " ".join(passage[15:]), "two words", "two. Words two", " ".join(passage) * 3,
    ]
    return texts, items


@pytest.mark.parametrize("window, k", [(10, 5), (10, 3), (6, 2)])
def test_all_windows_are_found(spark, window, k):
    texts, items = cases()
    docs = clashing(documents(spark, texts))
    rows = {r["doc_id"]: r for r in decontaminate(docs, spark.createDataFrame(items, "item_id long, text string"), window=window, k=k).collect()}
    for i, t in enumerate(texts):
        r = rows[i]
        assert (r["n_words"], r["n_hit"], r["n_items"], r["items_sha256"], r["contaminated"]) == brute(t, items, window), t


def test_repeated_rows_and_empty_tables(spark):
    items = spark.createDataFrame([(1, "a b c d e f g h i j")], "item_id long, text string")
    docs = documents(spark, ["a b c d e f g h i j", "a b c d e f g h i j", "other", None], [1, 1, 1, None])
    rows = decontaminate(docs, items).collect()
    assert sorted((r["n_hit"], r["contaminated"]) for r in rows) == [(0, False), (0, False), (10, True), (10, True)]
    assert {r["n_hit"] for r in decontaminate(docs, items.limit(0)).collect()} == {0}
    assert decontaminate(docs.limit(0), items).count() == 0


def test_plan_has_no_python(spark):
    items = spark.createDataFrame([(1, "a b c d e f g h i j")], "item_id long, text string")
    plan = decontaminate(documents(spark), items)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Pandas" not in plan and "Arrow" not in plan
