import random

from cubefind.llm.toxicity import score, train
from tests.llm.fixtures import frame, words

BAD = ["vilena", "grokust", "snarbel"]


def corpus(n=600, seed=1):
    rng = random.Random(seed)
    common = words(rng, 60)
    rows, labels = [], []
    for i in range(n):
        sentences = [" ".join(rng.choice(common) for _ in range(rng.randint(3, 12))) for _ in range(rng.randint(1, 25))]
        toxic = i % 5 == 0
        if toxic:
            for _ in range(rng.randint(1, 3)):
                k = rng.randrange(len(sentences))
                w = sentences[k].split()
                w.insert(rng.randrange(len(w)), rng.choice(BAD) + rng.choice(["", "en", "s"]))
                sentences[k] = " ".join(w)
        rows.append(". ".join(sentences) + ".")
        labels.append(int(toxic))
    return rows, labels


def test_learns_from_document_labels_and_finds_the_sentences(spark):
    rows, labels = corpus()
    docs = frame(spark, rows, extra=True)
    truth = spark.createDataFrame([(i, y) for i, y in enumerate(labels) if i % 3 != 1] + [(1, None), (None, 1)], "doc_id long, toxic long")
    got = score(docs, train(docs.select("doc_id", "text"), truth)).collect()
    held = [r for r in got if r.doc_id % 3 == 1]
    assert all((r.toxic_score >= 0.7) == bool(labels[r.doc_id]) for r in held)
    for r in held:
        text = r.text.encode()
        for s in r.sentences:
            part = text[s.start : s.end].decode().lower()
            assert any(b in part for b in BAD) and "." not in part
    assert docs.columns == list(got[0].asDict())[:-2]


def test_training_takes_a_bounded_sample(spark):
    rows, labels = corpus(300, 2)
    docs = frame(spark, rows)
    truth = spark.createDataFrame(list(enumerate(labels)), "doc_id long, toxic long")
    got = score(docs, train(docs, truth, most=50)).collect()
    assert sum((r.toxic_score >= 0.5) == bool(labels[r.doc_id]) for r in got) > 280


def test_edges(spark):
    docs = frame(spark, ["", None, "some words", "some words", "é" * 5000], [1, None, 2, 2, 3])
    empty = spark.createDataFrame([], "doc_id long, toxic long")
    got = score(docs, train(docs, empty)).collect()
    assert len(got) == 5 and all(r.toxic_score == 0 and r.sentences == [] for r in got)
    one = spark.createDataFrame([(2, 1), (2, 0)], "doc_id long, toxic long")
    assert {r.toxic_score for r in score(docs, train(docs, one)).collect()} == {0.0}
    assert score(frame(spark, []), train(docs, empty)).count() == 0


def plain_features(text):
    """The distinct features of each sentence, by a regular expression."""
    import re

    out = []
    for sentence in re.split(rb"[.!?\n]", (text or "").encode()):
        found = re.findall(rb"[0-9A-Za-z\x80-\xff]+", sentence.lower())
        if found:
            out.append({x for w in found for x in ((0, w), (1, w[:5]))})
    return out


def hashed(features):
    """Feature hashes, each from a text of that one word."""
    import pyarrow as pa

    from cubefind.llm.toxicity import sentence_words

    features = sorted(features)
    h = sentence_words(pa.array([w for _, w in features], pa.binary()))[0]
    return {f: int(h[2 * i + f[0]]) for i, f in enumerate(features)}


def plain_model(docs, truth, rounds, features=4096):
    """The same training, feature by feature, in plain Python."""
    import math

    bags = [(plain_features(docs[i]), y) for i, y in sorted(truth.items())]
    n, bad = len(bags), sum(y for _, y in bags)
    seen, toxic = {}, {}
    for sentences, y in bags:
        for f in set().union(*sentences):
            seen[f] = seen.get(f, 0) + 1
            toxic[f] = toxic.get(f, 0) + y
    chi = {f: (toxic[f] - c * bad / n) ** 2 / max(c * bad / n * (1 - bad / n) * (1 - c / n), 1e-9) for f, c in seen.items()}
    vocab = [f for f in seen if seen[f] >= 3 and chi[f] > 2 * math.log(max(2, len(seen))) + 5]
    assert len(vocab) <= features
    w, bias = dict.fromkeys(vocab, 0.0), -9.0
    speed, speed_b = dict.fromkeys(vocab, 1e-6), 1e-6
    for _ in range(rounds):
        step, step_b = {f: 3e-3 * w[f] for f in vocab}, 3e-3 * (bias + 9)
        for sentences, y in bags:
            p = [1 / (1 + math.exp(-max(-30, min(30, bias + sum(w.get(f, 0) for f in s))))) for s in sentences]
            none = math.prod(1 - min(x, 1 - 1e-12) for x in p)
            for s, x in zip(sentences, p):
                slope = (-none / max(1 - none, 1e-6) if y else 1.0) * x
                step_b += slope
                for f in s & w.keys():
                    step[f] += slope
        for f in vocab:
            speed[f] += step[f] ** 2
            w[f] -= 0.8 * step[f] / math.sqrt(speed[f])
        speed_b += step_b**2
        bias -= 0.3 * step_b / math.sqrt(speed_b)
    return w, bias


def test_against_a_plain_noisy_or(spark):
    import math

    import numpy as np

    rows, labels = corpus(120, 3)
    rows += ["", None, "?!", "one. two", "naïve Straße. " * 3]
    docs = frame(spark, rows, extra=True)
    truth = {i: y for i, y in enumerate(labels) if i % 3 != 1}
    table = spark.createDataFrame(list(truth.items()), "doc_id long, toxic long")
    words, weights, bias = train(docs, table, rounds=30)
    want, want_bias = plain_model(rows, truth, 30)
    at = hashed(want)
    got = dict(zip(np.frombuffer(words, np.uint64).tolist(), np.frombuffer(weights)))
    assert got.keys() == {at[f] for f in want} and want
    assert all(math.isclose(got[at[f]], x, rel_tol=1e-6, abs_tol=1e-9) for f, x in want.items()) and math.isclose(bias, want_bias, rel_tol=1e-6)
    for r in score(docs, (words, weights, bias)).collect():
        p = [1 / (1 + math.exp(-max(-30, min(30, bias + sum(want.get(f, 0) for f in s))))) for s in plain_features(r.text)]
        assert math.isclose(r.toxic_score, 1 - math.prod(1 - x for x in p), abs_tol=1e-9)
        assert [s.score >= 0.5 for s in r.sentences] == [True] * sum(x >= 0.5 for x in p)


def test_a_repeated_id_with_other_texts_is_defined(spark):
    rows, labels = corpus(200, 4)
    twice = [(i, t) for i, t in enumerate(rows)] + [(i, t + " vilena.") for i, t in enumerate(rows) if i % 4 == 0]
    truth = spark.createDataFrame(list(enumerate(labels)), "doc_id long, toxic long")
    models = []
    for parts in (1, 5):
        docs = spark.createDataFrame(twice if parts == 1 else twice[::-1], "doc_id long, text string").repartition(parts).cache()
        models.append(train(docs, truth, rounds=20))
    assert models[0] == models[1]
