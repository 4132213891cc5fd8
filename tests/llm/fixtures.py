"""Small document tables with the awkward rows every operator must take."""

import random

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def words(rng, n, size=400):
    return [rng.choice("abcdefgh") + "".join(rng.choice("aeioulnrst") for _ in range(rng.randint(1, 6))) for _ in range(n)]


def texts(seed=1, n=60):
    rng = random.Random(seed)
    passage = " ".join(words(rng, 70))
    base = [" ".join(words(rng, rng.randint(1, 300))) + "." for _ in range(n)]
    out = []
    for i, t in enumerate(base):
        if i % 7 == 0:
            t = t + "\n" + passage + "\n" + t[:50]
        if i % 9 == 0 and i:
            t = base[i - 1]
        if i % 11 == 0:
            t = t.replace(" ", "\n", 5).upper()
        out.append(t)
    long = " ".join(words(rng, 12_000))
    out += ["", None, "   \t\n", "é" * 500, "ab" * 400, "x", long, long[:-3] + " zz", "Ünïcode ÀÉ, don't — 12 3.5 <|endoftext|> end", "a" * 150]
    return out


def frame(spark, rows=None, ids=None, extra=False):
    rows = texts() if rows is None else rows
    ids = list(range(len(rows))) if ids is None else ids
    data = [(i, t, "en", f"s{(i or 0) % 3}", None if t is None else len(t)) for i, t in zip(ids, rows)]
    df = spark.createDataFrame(data, DOCS).repartition(3).cache()
    if extra:
        from pyspark.sql import functions as F

        for name in ("row_id", "start", "length", "bucket", "key", "held_out", "score", "kept", "n", "word", "pos", "fingerprint", "component_id", "sequence_id"):
            df = df.withColumn(name, F.lit(1))
        df = df.cache()
    return df
