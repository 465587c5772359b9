"""Small documents and pages with the awkward cases: null, empty, white space, long, repeated and unusual texts."""

import random

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def words(rng, n, letters="abcdefgh"):
    return [" ".join("".join(rng.choices(letters, k=rng.randint(2, 7))) for _ in range(n))][0]


def odd_texts():
    rng = random.Random(3)
    base = words(rng, 120)
    changed = base.split(" ")
    changed[60] = "zzz"
    return [
        None, "", "   \t\n", "one", "one two three", "One TWO three four", base, base, " ".join(changed), base.upper(), "éa ß x 漢字   \U0001f600 " * 4, "a" * 5000, "x y " * 4000, words(rng, 3000), "\x1c\x85 odd\x0bspace\x0c s \r\n line\nline\nline\n", "!!!! ### ||| ****", "<|endoftext|> hello",
    ]


def documents(spark, texts=None, ids=None):
    texts = odd_texts() if texts is None else texts
    ids = range(len(texts)) if ids is None else ids
    return spark.createDataFrame([(i, t, "en", "s", None if t is None else len(t)) for i, t in zip(ids, texts, strict=True)], SCHEMA)


def clashing(df):
    """With extra columns of names that operators use themselves."""
    from pyspark.sql import functions as F

    for c in ("fingerprint", "component_id", "score", "h1", "t", "w", "print", "label", "kept", "spans", "_bin", "length"):
        df = df.withColumn(c, F.lit("x"))
    return df
