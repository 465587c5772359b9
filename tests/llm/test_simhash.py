import re

import numpy as np
import xxhash
from fixtures import clashing, documents, odd_texts

from standing.llm import simhash


def plain_fingerprint(text):
    t = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    w = re.findall(r"[^\x20\x09-\x0D]+", t)
    grams = [" ".join(w[i : i + 4]) for i in range(max(1, len(w) - 3))] if w else []
    h = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0


def test_fingerprints():
    for t in odd_texts():
        assert simhash.fingerprint(t) == plain_fingerprint(t)


def brute_components(prints, ids, radius=4):
    parent = {i: i for i in range(len(prints))}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(prints)):
        for j in range(i):
            if bin(prints[i] ^ prints[j]).count("1") <= radius:
                a, b = sorted((root(i), root(j)))
                parent[b] = a
    sets = {}
    for i in range(len(prints)):
        sets.setdefault(root(i), []).append(ids[i])
    return [min(sets[root(i)]) for i in range(len(prints))]


def crowded(n, seed):
    """Fingerprints in chains and dense crowds."""
    rng = np.random.default_rng(seed)
    base = rng.integers(0, 1 << 63, n, dtype=np.uint64)
    out = [base]
    for k in range(1, 7):
        x = base.copy()
        for _ in range(k):
            x = x ^ (np.uint64(1) << rng.integers(0, 64, n).astype(np.uint64))
        out.append(x)
    crowd = [base[0] ^ np.uint64(sum(1 << int(b) for b in rng.choice(14, rng.integers(0, 7), replace=False))) for _ in range(300)]
    return np.unique(np.concatenate([*out, np.array(crowd, dtype=np.uint64)]))


def test_index_finds_every_pair_in_its_bucket():
    p = crowded(60, 1)
    p = p[np.argsort(simhash.gray_rank(p))]
    one = np.zeros(len(p), dtype=np.int64)
    q, hit = simhash.GrayIndex(p, one).search(p, one, 4)
    assert set(zip(q.tolist(), hit.tolist(), strict=True)) == set(zip(*map(list, np.nonzero(np.bitwise_count(p[:, None] ^ p[None, :]) <= 4)), strict=True))


def test_gray_neighbours_differ_in_one_bit():
    x = np.arange(256, dtype=np.uint64)
    order = x[np.argsort(simhash.gray_rank(x))]
    assert (np.bitwise_count(order[1:] ^ order[:-1]) == 1).all()


def test_links_close_to_the_same_sets_as_all_pairs(spark):
    p = crowded(40, 2)
    df = spark.createDataFrame([(int(x),) for x in p.view(np.int64)], "print long")
    got = {r["member"]: r["root"] for r in simhash.closure(simhash.print_links(df)).collect()}
    signed = p.view(np.int64).tolist()
    want = brute_components([int(x) for x in p], signed)
    assert [got.get(x, x) for x in signed] == want


def test_crowded_buckets_are_dealt_anew_and_lose_no_link(spark):
    p = crowded(40, 3)
    df = spark.createDataFrame([(int(x),) for x in p.view(np.int64)], "print long")
    whole = simhash.dealt_prints(df, radius=4, blocks=6, most=10_000)
    finer = simhash.dealt_prints(df, radius=4, blocks=6, most=20)
    largest = [d.groupBy("c", "v").count().agg({"count": "max"}).first()[0] for d in (whole, finer)]
    assert largest[1] < largest[0] and finer.count() > whole.count()
    got = {r["member"]: r["root"] for r in simhash.closure(simhash.print_links(df, most=20)).collect()}
    signed = p.view(np.int64).tolist()
    assert [got.get(x, x) for x in signed] == brute_components([int(x) for x in p], signed)


def test_every_pair_within_the_radius_shares_a_finer_mask():
    masks, choices = simhash.block_choices(4, 6)
    rng = np.random.default_rng(1)
    for c in choices:
        mask = sum(masks[b] for b in c)
        finer = simhash.finer_masks(mask, 4, 6)
        assert len(finer) == 15 and all(m & mask == mask for m in finer)
        rest = [b for b in range(64) if not mask >> b & 1]
        for _ in range(50):
            d = sum(1 << int(b) for b in rng.choice(rest, 4, replace=False))
            assert any(not d & m for m in finer)


def test_every_pair_within_the_radius_shares_a_choice_of_blocks():
    masks, choices = simhash.block_choices(4, 6)
    assert sum(masks) == (1 << 64) - 1
    rng = np.random.default_rng(0)
    for _ in range(500):
        d = sum(1 << int(b) for b in rng.choice(64, 4, replace=False))
        assert any(all(not d & masks[b] for b in c) for c in choices)


def test_documents(spark):
    texts = odd_texts()
    ids = [100 - i for i in range(len(texts))]
    rows = simhash.near_duplicates(clashing(documents(spark, texts, ids))).collect()
    prints = [plain_fingerprint(t) for t in texts]
    want = brute_components(prints, ids)
    assert {(r["doc_id"], r["fingerprint"], r["component_id"]) for r in rows} == {(i, f"{p:016x}", c) for i, p, c in zip(ids, prints, want, strict=True)}
    assert len(rows) == len(texts)


def test_repeated_rows_null_ids_and_no_rows(spark):
    df = documents(spark, ["a b c d e", "a b c d e", "a b c d e"], [7, 7, None])
    rows = simhash.near_duplicates(df).collect()
    assert len(rows) == 3 and {r["component_id"] for r in rows} == {7}
    assert simhash.near_duplicates(df.limit(0)).count() == 0
