import zlib

import numpy as np
import pytest
from fixtures import clashing, documents, odd_texts
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from standing.llm import packing


def plain_ids(text):
    return Tokenizer.from_file(packing.default_tokenizer()).encode(text or "", add_special_tokens=False).ids + [2]


@pytest.mark.parametrize("capacity", [1024, 50])
def test_round_trip(spark, capacity):
    texts = odd_texts()
    rows = packing.pack_documents(clashing(documents(spark, texts)), capacity=capacity).collect()
    by_doc, by_seq = {}, {}
    for r in rows:
        by_doc.setdefault(r["doc_id"], []).append(r)
        by_seq.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    assert set(by_doc) == set(range(len(texts)))
    for i, t in enumerate(texts):
        ids, at = plain_ids(t), 0
        for k, r in enumerate(sorted(by_doc[i], key=lambda r: r["piece"])):
            assert (r["piece"], r["start"]) == (k, at)
            part = ids[at : at + r["length"]]
            assert r["ids_crc32"] == zlib.crc32(np.array(part, dtype="<u4").tobytes())
            assert r["length"] == capacity or k == 0
            at += r["length"]
        assert at == len(ids)
    for places in by_seq.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= capacity
    total = sum(len(plain_ids(t)) for t in texts)
    assert -(-total // capacity) <= len(by_seq) <= -(-total // capacity) + 2


@settings(max_examples=200, deadline=None)
@given(st.lists(st.integers(1, 20), max_size=60))
def test_best_fit_is_close_to_the_optimum(lengths):
    bins, offsets, filled = packing.best_fit(np.array(lengths, dtype=np.int64), 20)
    assert sum(filled) == sum(lengths) and all(f <= 20 for f in filled)
    for b in range(len(filled)):
        own = sorted((offsets[i], lengths[i]) for i in range(len(lengths)) if bins[i] == b)
        at = 0
        for o, n in own:
            assert o == at
            at += n
    assert len(filled) <= 11 / 9 * -(-sum(lengths) // 20) + 20


def test_many_small_partitions_merge(spark):
    rng = np.random.default_rng(1)
    lengths = rng.integers(1, 100, 3000).tolist()
    pieces = spark.createDataFrame(list(enumerate(lengths)), "doc_id long, length long").repartition(30)
    from standing.llm.common import written

    rows = packing.pack(written(pieces, "test-pieces"), capacity=100).collect()
    assert len(rows) == 3000
    used = len({r["sequence_id"] for r in rows})
    assert used <= 1.02 * sum(lengths) / 100


def merged(parts, capacity, groups_of):
    """Bins left after a tree of merges over the lengths of each part; groups_of tells how many groups a round's bound counts."""
    n = len(parts)
    bins = [packing.best_fit(np.array(p, dtype=np.int64), capacity)[2] for p in parts]
    done = 0
    while True:
        sent = []
        for filled in bins:
            on = packing._goes_on(filled, capacity, 4, groups_of(n)) if n > 1 else np.zeros(len(filled), dtype=bool)
            done += int((~on).sum())
            sent.append(filled[on])
        if n == 1:
            return done
        n = -(-n // 8)
        bins = [packing.best_fit(np.concatenate(sent[k * 8 : k * 8 + 8]), capacity)[2] for k in range(n)]


@settings(max_examples=300, deadline=None)
@given(st.lists(st.lists(st.integers(1, 100), max_size=30), min_size=1, max_size=30))
def test_bins_that_stay_behind_make_no_more_sequences(parts):
    assert merged(parts, 100, lambda n: n) == merged(parts, 100, lambda n: 10**9)


@pytest.mark.parametrize("text", [" " * 3_000_000, "\n" * 3_000_000, "word " + " \t" * 400_000 + "end", "a" * 300_000])
def test_very_long_texts(text):
    assert np.frombuffer(packing.encoder(packing.default_tokenizer()).encode(text), dtype="<u4").tolist() == plain_ids(text)[:-1]


def test_no_rows(spark):
    assert packing.pack_documents(documents(spark).limit(0)).count() == 0


def test_any_tokenizer_file(spark):
    from standing import _tokenizer_assets

    rows = packing.pack_documents(documents(spark, ["Hello world", ""]), tokenizer=_tokenizer_assets.path("word_bpe_49k.json")).collect()
    assert {r["doc_id"] for r in rows} == {0, 1}
