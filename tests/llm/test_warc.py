import base64
import glob
import gzip
import hashlib
import os
import time
import zlib

import pytest
from pyspark.sql import functions as F

from standing.llm import warc

SCHEMA = "page_id long, url string, html string"
PAGES = [(1, "http://a/é", "<p>é</p>"), (2, "http://b", None), (3, None, ""), (4, "http://c\r\nX: y", "<p>é</p>"), (5, "http://d", "x" * 100_000), (6, "u", "WARC/1.1\r\n\x1f text"), (9, "u", "<p>é</p>"), (None, "u", "lonely"), (9, "u", "<p>é</p>")]


def digest(html):
    return base64.b32encode(hashlib.sha1((html or "").encode()).digest()).decode()


def test_round_trip(spark):
    df = spark.createDataFrame(PAGES, SCHEMA).withColumn("sha", F.lit("clash")).withColumn("payload", F.lit(1))
    rows = warc.archive_round_trip(df).collect()
    largest = {}
    for i, _, h in PAGES:
        if i is not None:
            largest[h or ""] = max(i, largest.get(h or "", i))
    want = sorted(((i, len((h or "").encode()), digest(h), "response" if i is None or i == largest[h or ""] else "revisit", None if i is None or i == largest[h or ""] else largest[h or ""]) for i, _, h in PAGES), key=str)
    assert sorted((tuple(r) for r in rows), key=str) == want
    assert warc.archive_round_trip(df.limit(0)).count() == 0


def test_least_bytes_exempts_small_payloads(spark, tmp_path):
    df = spark.createDataFrame([(1, "u", "aa"), (2, "u", "aa"), (3, "u", "a" * 50), (4, "u", "a" * 50)], SCHEMA)
    path = str(tmp_path / "w")
    warc.write_archives(df, path, least_bytes=10)
    kinds = {r["record_id"]: r["record_type"] for r in warc.read_archives(spark, path).collect()}
    assert kinds == {"<urn:page:1>": "response", "<urn:page:2>": "response", "<urn:page:3>": "revisit", "<urn:page:4>": "response"}


def test_files_are_plain_gzip_of_records_and_bounded(spark, tmp_path):
    df = spark.range(50).select(F.col("id").alias("page_id"), F.lit("u").alias("url"), F.concat(F.lit("page "), F.col("id")).alias("html")).coalesce(1)
    path = str(tmp_path / "w")
    warc.write_archives(df, path, records_per_file=20)
    files = sorted(glob.glob(f"{path}/part-*"))
    assert len(files) == 3
    whole = b"".join(gzip.open(f).read() for f in files)
    assert whole.count(b"WARC/1.1\r\n") == 50 and b"page 49" in whole


def members(n):
    return [gzip.compress(warc.record("response", f"<urn:page:{i}>", "u", f"payload {i}".encode(), warc.base32_sha1(f"payload {i}".encode()), len(f"payload {i}"), None, "2024-01-01T00:00:00Z"), mtime=0) for i in range(n)]


def read(data):
    good, bad = [], []
    for at, stop, fields, block, why in warc.salvage(data):
        (good if fields is not None else bad).append((at, stop, fields and fields["warc-record-id"], why))
    return [g[2] for g in good], bad


def test_sound_archives_have_no_gaps():
    assert read(b"".join(members(4))) == ([f"<urn:page:{i}>" for i in range(4)], [])
    assert read(b"") == ([], [])


@pytest.mark.parametrize("damage", ["flip", "cut", "junk", "zeros", "head"])
def test_later_records_are_salvaged_and_gaps_logged(damage):
    m = members(5)
    start = len(m[0]) + len(m[1])
    broken = {
        "flip": m[2][:40] + bytes([m[2][40] ^ 255]) + m[2][41:], "cut": m[2][: len(m[2]) // 2], "junk": b"\x1f\x8b\x08junk\x1f\x8b\x08" + b"?" * 50, "zeros": b"\0" * len(m[2]), "head": m[2][3:],
    }[damage]
    ids, gaps = read(b"".join([*m[:2], broken, *m[3:]]))
    assert [i for i in ids if i != "<urn:page:2>"] == [f"<urn:page:{i}>" for i in (0, 1, 3, 4)]
    assert len(gaps) == 1 and gaps[0][0] == start and gaps[0][1] == start + len(broken) and gaps[0][3]


def test_records_that_fail_their_checks_are_quarantined():
    good = warc.record("response", "<urn:page:1>", "u", b"data", warc.base32_sha1(b"data"), 4, None, "d")
    wrong = good.replace(b"data\r\n\r\n", b"dota\r\n\r\n")
    short = good.replace(b"Content-Length: 75", b"Content-Length: 70")
    for bad in (wrong, short if short != good else wrong):
        ids, gaps = read(gzip.compress(bad) + gzip.compress(good))
        assert ids == ["<urn:page:1>"] and len(gaps) == 1
    # uncompressed records among junk are found by their version line
    ids, gaps = read(b"junk" + good + b"more junk" + good + wrong)
    assert ids == ["<urn:page:1>"] * 2 and [g[0] for g in gaps] == [0, 4 + len(good), 13 + 2 * len(good)]


def test_damaged_files_through_spark(spark, tmp_path):
    m = members(6)
    os.makedirs(tmp_path / "w")
    (tmp_path / "w" / "part-0").write_bytes(b"".join([*m[:3], b"garbage", *m[3:]]))
    (tmp_path / "w" / "part-1").write_bytes(m[0][:50])
    rows = warc.read_archives(spark, str(tmp_path / "w")).collect()
    assert sum(r["record_type"] == "response" for r in rows) == 6
    gaps = [(os.path.basename(r["file"]), r["at"], r["stop"]) for r in rows if r["record_type"] == "quarantined"]
    at = sum(map(len, m[:3]))
    assert sorted(gaps) == [("part-0", at, at + 7), ("part-1", 0, 50)]
    assert {bytes(r["payload"]) for r in rows if r["payload"] is not None} == {f"payload {i}".encode() for i in range(6)}


def plain(i, text):
    return warc.record("response", f"<urn:page:{i}>", "u", text, warc.base32_sha1(text), len(text), None, "d")


@pytest.mark.parametrize("damage", ["digest", "length", "cut", "flip", "checksum"])
@pytest.mark.parametrize("level", [0, 6])
def test_records_of_one_member_are_salvaged_around_the_damage(damage, level):
    texts = [hashlib.sha256(bytes([i])).hexdigest().encode() * 50 for i in range(9)]
    records = [plain(i, t) for i, t in enumerate(texts)]
    sound = gzip.compress(b"".join(records), level, mtime=0)
    places = [sum(map(len, records[:k])) for k in range(10)]
    half = len(sound) // 2
    out = len(zlib.decompressobj(31).decompress(sound[:half]))  # so much comes out of the first half
    sure = {k for k in range(9) if places[k + 1] <= out}
    if damage in ("digest", "length"):
        records[4] = records[4].replace(texts[4], texts[4][:-1] + b"?") if damage == "digest" else records[4].replace(b"\r\nContent-Length: 3", b"\r\nContent-Length: 2")
        whole = gzip.compress(b"".join(records), level, mtime=0)
    elif damage == "cut":
        whole = sound[:half]
    elif damage == "checksum":
        whole, sure = sound[:-8] + bytes([sound[-8] ^ 1]) + sound[-7:], set(range(9))
    else:
        whole = sound[:half] + bytes([0xFF] * 64) + sound[half + 64 :]
    after = gzip.compress(plain(9, b"after"), mtime=0)
    ids, gaps = read(gzip.compress(plain(-1, b"before"), mtime=0) + whole + after)
    start = len(gzip.compress(plain(-1, b"before"), mtime=0))
    got = [int(x[len("<urn:page:") : -1]) for x in ids]
    assert got[0] == -1 and got[-1] == 9 and got == sorted(set(got))
    assert sure and sure - {4} <= set(got)
    assert gaps and gaps[0][0] == start and gaps[-1][1] <= start + len(whole)
    if damage in ("digest", "length"):
        assert set(got) == {-1, 0, 1, 2, 3, 5, 6, 7, 8, 9} and len(gaps) == 1
        assert f"bytes {places[4]} to {places[5]}" in gaps[0][3]


@pytest.mark.parametrize("kind", ["members", "one member", "plain", "broken members", "broken heads", "markers"])
def test_time_grows_in_line_with_the_file(kind):
    """Four times the file takes about four times as long; a search or a copy of the rest for each record would take sixteen times."""
    def made(n):
        parts = [warc.record("response", f"<urn:page:{i}>", "u", os.urandom(700), "x", 700, None, "2024-01-01T00:00:00Z") for i in range(n)]
        if kind == "plain":
            return b"".join(parts)
        if kind == "one member":
            return gzip.compress(b"".join(parts), 1)
        if kind == "broken heads":
            return b"".join(b"WARC/1.1\r\nA: b\r\nbroken " + p[20:700] for p in parts)
        if kind == "markers":
            return b"\x1f\x8b\x08WARC/1.1\r\n" * (30 * n)
        whole = [gzip.compress(p, 1) for p in parts]
        return b"".join(w[:400] + b"?" + w[401:] for w in whole) if kind == "broken members" else b"".join(whole)

    def seconds(data):
        begin = time.perf_counter()
        for _ in warc.salvage(data):
            pass
        return time.perf_counter() - begin

    small, large = made(1000), made(4000)
    assert min(seconds(large) for _ in range(3)) < 8 * min(seconds(small) for _ in range(3)) + 0.05
