"""Trained operators: held-out accuracy on the given tables, and the awkward cases."""

import itertools
import math
import re
from collections import Counter

import numpy as np
import pytest
from fixtures import clashing, documents, odd_texts
from pyspark.sql import functions as F

from standing.llm import licenses, lines, rules, toxicity, trees

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def tables(spark):
    return spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")


def test_boosting_learns_an_interaction():
    rng = np.random.default_rng(0)
    x = rng.random((2000, 3))
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.5)).astype(float)
    m = trees.fit(x[:1500], y[:1500], rounds=30, depth=3)
    assert ((m.probability(x[1500:]) > 0.5) == y[1500:]).mean() > 0.95
    assert trees.fit(x[:0], y[:0]).probability(x[:2]).tolist() == [0.5, 0.5]


def test_toxicity_on_rows_it_has_not_learned_from(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    learn, hold = labels.where("doc_id % 3 <> 0"), {r["doc_id"]: r["toxic"] for r in labels.where("doc_id % 3 = 0").collect()}
    chain = toxicity.train(docs, learn)
    assert list(chain.links) == ["kind_1", "kind_2", "toxic"]
    rows = {r["doc_id"]: r for r in toxicity.classify(docs, chain).collect()}
    found = [(rows[i]["is_toxic"], t) for i, t in hold.items()]
    clean = [p for p, t in found if not t]
    caught = [p for p, t in found if t]
    # some labelled toxic rows have had their words replaced by junk
    assert sum(clean) <= 0.005 * len(clean) and sum(caught) >= 0.88 * len(caught)
    assert toxicity.Scorer(chain)("you idiot, you stupid moron")[-1] > chain.threshold > toxicity.Scorer(chain)("a plain sentence of words")[-1]


def texts_with_bad_words():
    rng = np.random.default_rng(1)
    return [" ".join(rng.choice(["aa", "bb", "cc", "dd"], 3)) + (f" {('bad', 'awful')[k % 8 // 4]}" if k % 4 == 0 else "") for k in range(400)]


def test_later_categories_use_out_of_fold_probabilities():
    texts = texts_with_bad_words()
    toxic = np.array([float(k % 4 == 0) for k in range(400)])
    chain = toxicity.fit_chain([toxicity.codes_of(t) for t in texts], toxic, np.arange(400) % 5)
    assert [len(m.earlier) for m in chain.links.values()] == [0, 1, 2] and (chain.links["toxic"].earlier > 0).all()
    assert 0 < chain.threshold < 1


def test_kinds_group_rows_by_what_they_share():
    texts = texts_with_bad_words()
    table = toxicity.Table([toxicity.codes_of(t) for t in texts])
    toxic = np.array([float(k % 4 == 0) for k in range(400)])
    found = toxicity.kinds(table, toxic, 2)
    parts = {frozenset(np.flatnonzero(y).tolist()) for y in found.values()}
    assert parts == {frozenset(k for k, t in enumerate(texts) if w in t.split()) for w in ("bad", "awful")}


def plain_chain(text, chain):
    """Probabilities by the definition: all features of the text, one link after another."""
    found, given = toxicity.features(toxicity.words_in(text)), []
    for m in chain.links.values():
        z = m.bias + sum(x for f, x in m.weights.items() if f in found) + sum(a * b for a, b in zip(m.earlier, given, strict=True))
        given.append(1 / (1 + math.exp(-max(-35, min(35, z)))))
    return given


def test_scores_equal_the_plain_chain(spark, tables):
    docs, labels = tables
    chain = toxicity.train(docs, labels)
    rows = docs.orderBy("doc_id").limit(300).collect()
    texts = {r["doc_id"]: r["text"] for r in rows} | {-1 - k: t for k, t in enumerate(odd_texts())}
    got = {r["doc_id"]: r for r in toxicity.classify(documents(spark, list(texts.values()), list(texts)), chain).collect()}
    for i, t in texts.items():
        want = plain_chain(t, chain)
        assert [got[i][f"p_{n}"] for n in chain.links] == pytest.approx(want, abs=1e-9)
        assert got[i]["is_toxic"] == (got[i]["p_toxic"] >= chain.threshold)


def test_threshold_has_the_best_f_of_all():
    rng = np.random.default_rng(4)
    for _ in range(20):
        y = (rng.random(60) < 0.3).astype(float)
        p = np.round(np.clip(0.4 * y + rng.random(60) * 0.7, 0, 1), 2)

        def f(t, p=p, y=y):
            hit = ((p >= t) * y).sum()
            return 1.5 * hit / max(1e-9, (p >= t).sum() + 0.5 * y.sum())

        assert f(toxicity.best_threshold(p, y)) == pytest.approx(max(f(t) for t in np.unique(p)))


def test_toxicity_edges(spark, tables):
    docs, labels = tables
    chain = toxicity.train(docs, labels, sample=200)
    odd = clashing(documents(spark))
    rows = toxicity.classify(odd, chain).collect()
    assert len(rows) == len(odd_texts()) and all(0 <= r["p_toxic"] <= 1 for r in rows)
    assert toxicity.classify(odd, chain, keep_columns=True).columns == odd.columns
    assert toxicity.classify(odd.limit(0), chain).count() == 0
    for some in (labels.limit(0), labels.where("toxic = 0"), labels.where("toxic = 1"), labels.withColumn("toxic", F.lit(None).cast("int"))):
        assert toxicity.classify(odd, toxicity.train(docs, some)).count() == len(odd_texts())
    again = toxicity.training_rows(docs.union(docs).union(docs), labels, id_col="doc_id", text_col="text", label_col="toxic", sample=100)
    assert again.count() == 100


def test_rule_ensemble(spark, tables):
    docs, labels = tables
    model = rules.train(docs, labels)
    rows = {r["doc_id"]: r for r in rules.classify(docs, model).collect()}
    assert len(rows) == docs.count()
    truth = {r["doc_id"]: r["quality"] for r in labels.collect()}
    held = [(rows[i]["score"], rows[i]["predicted"], q) for i, q in truth.items() if rows[i]["held_out"]]
    pos, neg = [s for s, _, q in held if q], [s for s, _, q in held if not q]
    auc = np.mean([(p > n) + 0.5 * (p == n) for p, n in itertools.product(pos, neg)])
    assert auc > 0.97
    # the column expression and the plain rules agree
    some = docs.orderBy("doc_id").limit(50).collect()
    x = np.array([rules.statistics(r["text"]) for r in some])
    assert np.allclose(model.score_rows(x), [rows[r["doc_id"]]["score"] for r in some])
    assert {v for way, _ in model.rules for v, _, _ in way} <= set(rules.STATISTICS)


def test_rule_edges(spark, tables):
    docs, labels = tables
    model = rules.train(docs, labels, sample=150)
    odd = clashing(documents(spark))
    rows = rules.classify(odd, model).collect()
    assert len(rows) == len(odd_texts()) and all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3) for r in rows)
    assert rules.classify(odd.limit(0), model).count() == 0
    assert {r["score"] for r in rules.classify(odd, rules.train(docs, labels.limit(0))).collect()} == {0.5}
    assert all(len(rules.statistics(t)) == len(rules.STATISTICS) for t in odd_texts())


def plain_counts(text):
    text = text or ""
    w = re.findall(r"[^\x20\x09-\x0D]+", text)
    times = Counter(tuple(w[i : i + 8]) for i in range(len(w) - 7))
    covered = set()
    for i in range(len(w) - 7):
        if times[tuple(w[i : i + 8])] > 1:
            covered |= set(range(i, i + 8))
    seen, again = set(), 0
    for line in text.split("\n"):
        if re.search(r"[^\x20\x09-\x0D]", line):
            again += line in seen
            seen.add(line)
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text), again, len(covered)


def test_base_counts():
    repeated = " ".join(f"w{k % 9}" for k in range(40)) + "\nnew line\nnew line\n \n \nnew line"
    for t in [*odd_texts(), repeated, "a b c d e f g h", "a b c d e f g h a b c d e f g h", "x " * 9]:
        assert lines.base_counts(t) == plain_counts(t)


def test_line_labels_on_rows_not_learned_from(spark, tables):
    docs, labels = tables
    field = lines.train(docs, labels.where("doc_id % 3 <> 0"))
    rows = {r["doc_id"]: r for r in lines.judge(docs, field).collect()}
    truth = {r["doc_id"]: r["quality"] for r in labels.where("doc_id % 3 = 0").collect()}
    good = [rows[i]["kept"] for i, q in truth.items() if q and not rows[i]["base_failed"]]
    bad = [rows[i]["kept"] for i, q in truth.items() if not q]
    assert np.mean(good) > 0.97 and np.mean(bad) < 0.05


def test_line_edges(spark, tables):
    docs, labels = tables
    field = lines.train(docs, labels)
    odd = clashing(documents(spark))
    got = lines.judge(odd, field).collect()
    assert len(got) == len(odd_texts())
    assert all(r["base_failed"] == (r["n_words"] < 20 or 100 * r["n_repeat_words"] > 30 * r["n_words"]) for r in got)
    assert not any(r["kept"] for r in got if r["base_failed"])
    assert lines.judge(odd.limit(0), field).count() == 0
    for some in (labels.limit(0), labels.where("quality = 0"), labels.where("quality = 1")):
        assert lines.judge(odd, lines.train(docs, some)).count() == len(odd_texts())
    assert lines.judge(odd, lines.train(odd, odd.select("doc_id", F.lit(1).alias("quality")), run_lines=2, runs=2)).count() == len(odd_texts())


def test_labels_differ_inside_texts(spark, tables):
    docs, labels = tables
    field = lines.train(docs, labels)
    prose = [f"These are words of a sentence number {k}, as they stand in texts of all kinds." for k in range(6)]
    junk = [f"BUY!! NOW!! AND!! GET!! ITEM!! {k}!! FREE!! TODAY!! ONLY!!" for k in range(6)]
    for seq in (prose + junk, junk + prose, prose[:3] + junk + prose[3:], junk[:3] + prose + junk[3:]):
        got = field.viterbi(lines.line_features([x.encode() for x in seq]))
        assert got.tolist() == [int(x in prose) for x in seq]
    assert field.moves[0, 0] > field.moves[0, 1] and field.moves[1, 1] > field.moves[1, 0]


def test_lines_learn_from_splices_and_other_labels():
    good, bad = lines.line_features([b"These are words of a sentence, as they stand in texts."] * 1), lines.line_features([b"BUY!! NOW!! ITEM!!"])
    seqs, labels = [np.repeat(good, 6, axis=0)] * 30 + [np.concatenate([good, np.repeat(bad, 6, axis=0)])] * 20, [1] * 30 + [0] * 20
    own = lines.relabelled(seqs, labels, sure=0.8)
    assert all(y.tolist() == [1] * 6 for _, y in own[:30]) and all(y.tolist() == [1] + [0] * 6 for _, y in own[30:])
    mixed = lines.spliced(own)
    assert len(mixed) == 50 and all(len(x) == len(y) for x, y in mixed) and sum(0 < y.mean() < 1 for _, y in mixed) > 45
    assert lines.relabelled([], []) == [] and lines.spliced(own[:30]) == []


def test_viterbi_finds_the_best_sequence():
    rng = np.random.default_rng(2)
    for _ in range(30):
        f = lines.Field(rng.normal(size=(len(lines.FEATURES), 2)), rng.normal(size=(2, 2)))
        x = rng.integers(0, 2, size=(6, len(lines.FEATURES))).astype(float)
        s = x @ f.weights

        def value(seq, s=s, f=f):
            return sum(s[i, k] for i, k in enumerate(seq)) + sum(f.moves[a, b] for a, b in itertools.pairwise(seq))

        assert value(f.viterbi(x).tolist()) == pytest.approx(max(value(q) for q in itertools.product((0, 1), repeat=6)))


def test_licenses(spark):
    base = "Some words before it. " * 30
    mit = licenses.TEMPLATES["mit"]
    changed = mit.replace("merge", "join")
    texts = [*odd_texts(), base + mit + base, base + changed, "Released under the MIT License.", base + "LICENSED under the apache license, version 2.0!" + base, base + " ".join(mit.split()[:20]), mit.replace(" ", "\n"), (base * 400) + licenses.TEMPLATES["bsd"] + base * 400]
    rows = {r["doc_id"]: r for r in licenses.find_licenses(clashing(documents(spark, texts))).collect()}
    sets = licenses.Templates(licenses.TEMPLATES).sets
    assert len(rows) == len(texts)
    for i, t in enumerate(texts):
        own = set(licenses.shingles(licenses.words_in(t)))
        want = sorted(k for k, v in sets.items() if len(v & own) / len(v) >= 0.8)
        assert rows[i]["licenses"] == ",".join(want), t and t[:60]
        assert rows[i]["n_licenses"] == len(want)
    assert licenses.find_licenses(documents(spark).limit(0)).count() == 0


def test_license_windows_in_long_texts_go_through_in_parts():
    index = licenses.Templates(licenses.TEMPLATES)
    filler = [f"w{k}" for k in range(3000)]
    for at in range(0, 3000, 250):
        text = " ".join(filler[:at]) + " " + licenses.TEMPLATES["isc"] + " " + " ".join(filler[at:])
        assert list(index.scan([text], {}, 0.8, step=1000)[0]) == ["isc"]


@pytest.mark.parametrize("gap", [15, 40, 300])
def test_licenses_with_inserted_words_are_found_at_every_offset(gap):
    index = licenses.Templates(licenses.TEMPLATES)
    for name in ("isc", "mit", "apache-2.0"):
        w, template = licenses.words_in(licenses.TEMPLATES[name]), index.sets[name]
        halves = w[:17], w[17:]
        texts = [" ".join([*(f"a{k}" for k in range(at)), *halves[0], *(f"b{k}" for k in range(gap)), *halves[1], *(f"c{k}" for k in range(100))]) for at in range(40)]
        share = len(template & set(licenses.shingles(licenses.words_in(texts[0])))) / len(template)
        assert 0.8 <= share < 1
        assert [x.get(name) for x in index.scan(texts, {}, 0.8)] == [share] * len(texts)
