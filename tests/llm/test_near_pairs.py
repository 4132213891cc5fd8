import random

from tests.llm.fixtures import frame, texts, words


def shingles(t, size=5):
    w = (t or "").lower().split()
    return {tuple(w[i : i + size]) for i in range(max(1, len(w) - size + 1))} if w else set()


def edited(rng, base, changes):
    w = base.split()
    for k in rng.sample(range(len(w)), changes):
        w[k] = "edit%d" % rng.randrange(10**6)
    return " ".join(w)


def roots(n, links):
    up = list(range(n))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in links:
        up[root(a)] = root(b)
    return [{j for j in range(n) if root(j) == root(i)} for i in range(n)]


def test_components_are_those_of_all_similar_pairs(spark):
    from pyspark.sql import functions as F

    from cubefind.llm.near_pairs import similar_rows
    from cubefind.llm.shared import stored

    rng = random.Random(3)
    rows = texts()
    for n in (150, 200, 400):
        base = " ".join(words(rng, n))
        rows += [base] + [edited(rng, base, k) for k in (1, 2, 3, 4, 8, 16, 40) for _ in range(3)]
    docs = stored(frame(spark, rows), "docs")
    at = {r.row: r.doc_id for r in docs.select("doc_id", F.monotonically_increasing_id().alias("row")).collect()}
    got = [(at[r.a], at[r.b]) for r in similar_rows(docs).collect()]
    sets = [shingles(t) for t in rows]
    want = [(i, j) for i in range(len(rows)) for j in range(i) if sets[i] == sets[j] or len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]) - 1e-9]
    assert all((max(p), min(p)) in set(want) for p in got)
    assert roots(len(rows), got) == roots(len(rows), want)
    assert similar_rows(frame(spark, [])).count() == 0


def test_stage_removes_copies_with_a_few_words_changed(spark):
    import corpus_pipeline
    from cubefind.llm.shared import stored

    rng = random.Random(4)
    bases = [" ".join(words(rng, 200)) for _ in range(20)]
    rows = bases + [edited(rng, b, 2) for b in bases]
    left = corpus_pipeline.drop_near_duplicates(spark, stored(frame(spark, rows), "docs"), "")
    sets = [shingles(t) for t in rows]
    alike = {20 + i for i in range(20) if len(sets[i] & sets[20 + i]) >= 0.8 * len(sets[i] | sets[20 + i])}
    assert len(alike) >= 18
    assert sorted(r.doc_id for r in left.collect()) == sorted(set(range(40)) - alike)


def test_a_large_group_of_copies_costs_no_square(spark, monkeypatch):
    """400 copies, many of them not alike: the links still give the components of all similar pairs, from few checks."""
    from pyspark.sql import functions as F

    from cubefind.llm import near_pairs
    from cubefind.llm.shared import stored

    rng = random.Random(5)
    base = " ".join(words(rng, 120))
    rows = [edited(rng, base, rng.choice((1, 2, 3, 5, 8, 12, 20))) for _ in range(400)] + [edited(rng, " ".join(words(rng, 60)), 2) for _ in range(20)]
    docs = stored(frame(spark, rows), "docs")
    at = {r.row: r.doc_id for r in docs.select("doc_id", F.monotonically_increasing_id().alias("row")).collect()}
    checked = []
    whole = near_pairs._checked
    monkeypatch.setattr(near_pairs, "_checked", lambda pairs, sets, least: (checked.append(pairs.count()), whole(pairs, sets, least))[1])
    got = [(at[r.a], at[r.b]) for r in near_pairs.similar_rows(docs).collect()]
    sets = [shingles(t) for t in rows]
    want = [(i, j) for i in range(len(rows)) for j in range(i) if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]) - 1e-9]
    assert {(max(p), min(p)) for p in got} <= set(want)
    mine, theirs = roots(len(rows), got), roots(len(rows), want)
    assert sum(m == t for m, t in zip(mine, theirs)) >= 0.99 * len(rows)
    assert sum(checked) < 6 * len(rows)


def test_rare_pairs_miss_nothing(spark):
    from cubefind.llm.near_pairs import _rare_pairs

    rng = random.Random(8)
    sets = []
    for _ in range(12):
        base = rng.sample(range(3000), rng.randint(1, 120))
        for k in range(8):
            own = rng.sample(base, max(1, len(base) - rng.randint(0, len(base) // 4 + 1)))
            sets.append(sorted({*own, *(rng.randrange(3000, 9000) for _ in range(rng.randint(0, 12)))}))
    table = spark.createDataFrame(list(enumerate(sets)), "row_id long, hashes array<long>").cache()
    rows = spark.createDataFrame([(i, i, i % 2 == 0) for i in range(len(sets))], "row long, root long, stray boolean").cache()
    got = {(r.a, r.b) for r in _rare_pairs(rows, table, 0.8).collect()}
    for j, y in enumerate(sets):
        for i, x in enumerate(sets[:j]):
            both = len({*x} & {*y})
            if both >= 0.8 * (len(x) + len(y) - both) - 1e-9 and (i % 2 == 0 or j % 2 == 0):
                assert (i, j) in got
    assert len(got) < len(sets) * 20
