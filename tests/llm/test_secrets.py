import re
import tracemalloc
from hashlib import sha256

import numpy as np
import pytest
from fixtures import clashing, documents, odd_texts
from hypothesis import given, settings
from hypothesis import strategies as st

from standing.llm import common, secrets

KEY = "AKIA" + "ABCD1234EFGH5678"
TEXTS = [
    *odd_texts(), f'é password="{"a1" * 6}" and {KEY}, {"0f" * 20}!', "TOKEN : 'abcdefgh' token=short secret= =x api_key=ABCDEFGHIJ apikey:zzzzzzzzz ſecret=12345678", "AKIA" * 8, "AKIAabc AKIA1234567890A", "deadbeef" * 4, "g" + "ab" * 15, f"passwd=passwd=12345678 token=token={KEY}",
    "-----BEGIN RSA PRIVATE KEY-----\nMIIB\n-----END RSA PRIVATE KEY-----", "ghp_" + "a1B2" * 10, "postgres://u:pass@host.example/x",
]


def plain(text):
    text = text or ""
    found = []
    for k, (kind, pattern, flags, group, least) in enumerate([
        ("assign", r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A, 2, 8), ("access", r"AKIA[A-Z0-9]+", 0, 0, 16), ("hex", r"[0-9a-f]+", 0, 0, 32),
    ]):
        found += [(m.start(), k, kind, m.end()) for m in re.finditer(pattern, text, flags) if len(m.group(group)) >= least]
    return [f"{kind}:{s}:{e}" for s, _, kind, e in sorted(found)]


def test_base_spans(spark):
    rows = {r["doc_id"]: r for r in secrets.find_secrets(clashing(documents(spark, TEXTS))).collect()}
    assert len(rows) == len(TEXTS)
    for i, t in enumerate(TEXTS):
        want = plain(t)
        assert rows[i]["base_sha256"] == sha256(",".join(want).encode()).hexdigest(), t
        assert [rows[i][f"n_{k}"] for k in ("assign", "access", "hex")] == [sum(x.startswith(k) for x in want) for k in ("assign", "access", "hex")]
        assert [x for x in rows[i]["spans"].split(",") if x.split(":")[0] in ("assign", "access", "hex")] == want
    assert "private_key" in rows[len(TEXTS) - 3]["spans"] and "github" in rows[len(TEXTS) - 2]["spans"] and "url_login" in rows[len(TEXTS) - 1]["spans"]


def test_queries_of_rules():
    q = secrets.trigram_query
    assert q("[0-9a-f]+") is True and q("a.?b") is True and q("ab") is True
    assert q("abcd") == ("and", (b"abc", b"bcd"))
    assert q("abc|xyz") == ("or", (b"abc", b"xyz"))
    assert q("AKIA[A-Z0-9]+") == ("and", (b"aki", b"kia"))
    assert q("ab(c|d)e") == ("or", (("and", (b"abc", b"bce")), ("and", (b"abd", b"bde"))))
    assert q("(abc)*") is True and q("(?:abc)?") is True


PATTERNS = [r.pattern for r in secrets.RULES] + ["abc|bcd", "a(b|c)+d", "(ab?c){2,3}x", "[ab][bc]a", "(?:ab|ba)c*abc", "abc?d", "(abc|a)b", "x*abc", "(a|b|ab)c{2}"]


@settings(max_examples=300, deadline=None)
@given(st.text("abcdx ", max_size=12), st.sampled_from(PATTERNS))
def test_no_match_escapes_the_index(text, pattern):
    query = secrets.trigram_query(pattern)
    index = secrets.TrigramIndex(secrets.trigrams_of(query))
    index.fill(["unrelated".encode(), text.encode(), b""])
    if re.search(pattern, text):
        assert 1 in index.candidates(query)


def test_long_texts_are_indexed_in_runs():
    index = secrets.TrigramIndex({b"abc"})
    index.fill([b"x" * 1000 + b"abc", b"ab", b"c", b"ABC"], step=64)
    assert index.postings[b"abc"].tolist() == [0, 3]
    assert isinstance(index.candidates(("and", (b"abc", b"zzz"))), np.ndarray)


def test_masking(spark):
    df = documents(spark, [f"key {KEY} end", None, "", "clean text"])
    rows = {r["doc_id"]: r for r in secrets.masked(df).collect()}
    assert rows[0]["text"] == "key [SECRET] end" and rows[0]["n_chars"] == len("key [SECRET] end")
    assert rows[1]["text"] is None and rows[2]["text"] == "" and rows[3]["text"] == "clean text"
    assert secrets.masked(df).schema == df.schema
    assert secrets.find_secrets(df.limit(0)).count() == 0


def test_masking_leaves_other_lengths_and_takes_any_mark(spark):
    df = spark.createDataFrame([(0, KEY, 3), (1, KEY, None), (2, "clean", 3), (3, "clean", None), (4, None, 3), (5, f"{KEY} " * 3, 3), (6, KEY, 3)], "doc_id long, text string, n_chars long")
    assert {r["doc_id"]: (r["text"], r["n_chars"]) for r in secrets.masked(df, mark="").collect()} == {0: ("", 0), 1: ("", 0), 2: ("clean", 3), 3: ("clean", None), 4: (None, 3), 5: ("   ", 3), 6: ("", 0)}
    assert {r["n_chars"] for r in secrets.masked(df.where("doc_id = 0"), mark=KEY).collect()} == {3}


def test_memory_is_given_back_after_the_last_batch(monkeypatch):
    seen = []
    monkeypatch.setattr(common, "give_back", lambda: seen.append("given back"))
    assert list(common.giving_back(lambda batches: (seen.append(x) or -x for x in batches))(iter([1, 2]))) == [-1, -2]
    assert seen == [1, 2, "given back"]


@pytest.mark.parametrize("spans, want", [([], "abcdef"), ([(0, 0, 2), (1, 1, 3)], "*def"), ([(0, 0, 1), (5, 0, 6)], "*bcde*")])
def test_redaction(spans, want):
    assert secrets.redact("abcdef", spans, "*") == want


def test_logins_of_any_length_are_found_and_masked():
    urls = [f"https://{'u' * a}:{'p' * b}@host.example" for a in (1, 64, 65, 300) for b in (3, 64, 65, 500)]
    place = [r.kind for r in secrets.RULES].index("url_login")
    for url, spans in zip(urls, secrets.scan([f"see {u} there" for u in urls]), strict=True):
        assert (4, place, 4 + len(url)) in spans
        assert secrets.redact(f"see {url} there", spans) == "see [SECRET] there"


@pytest.mark.parametrize("most", [0, 1, 300, 1 << 18])
def test_blocks_change_no_span(most):
    texts = [*TEXTS, None, *TEXTS[::-1]]
    names = [r.kind for r in secrets.RULES]
    for t, spans in zip(texts, secrets.scan(texts, most=most), strict=True):
        assert [x for x in (f"{names[k]}:{s}:{e}" for s, k, e in spans) if x.split(":")[0] in ("assign", "access", "hex")] == plain(t)
    assert [i for b in secrets.blocks([t or "" for t in texts], most) for i in b] == list(range(len(texts)))


def test_memory_of_a_scan_does_not_grow_with_the_number_of_texts():
    texts = [f"{i} {KEY} " + "no secret here " * 270 for i in range(4000)]  # 16 MB; the index of all of them took 100 MB and more
    tracemalloc.start()
    try:
        found = secrets.scan(texts)
        held = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert len(found) == 4000 and all(len(x) == 1 for x in found)
    assert held < 16e6
