import hashlib
import random
import re

from cubefind.llm import chunk_recipes
from cubefind.llm.chunk_recipes import cut_points, equal_texts
from tests.llm.fixtures import frame, texts


def normal(t):
    return re.sub(r"[\x20\x09-\x0D]", "", t or "")


def brute(rows, ids):
    groups = {}
    for k, (i, t) in enumerate(zip(ids, rows)):
        groups.setdefault(normal(t), []).append((-len(t or ""), i is None, i or 0, k))
    out = []
    for k, (i, t) in enumerate(zip(ids, rows)):
        g = groups[normal(t)]
        best = min(g)
        out.append((str(i), str(ids[best[3]]), len(g), hashlib.sha256(normal(t).encode()).hexdigest()))
    return sorted(out), len(groups)


def check(spark, rows, ids, **kw):
    got = equal_texts(frame(spark, rows, ids, **kw)).collect()
    want, groups = brute(rows, ids)
    assert sorted((str(r.doc_id), str(r.keep_id), r.group_size, r.text_sha256) for r in got) == want
    assert sum(r.kept for r in got) == groups
    assert all(r.kept == (r.row_id == r.keep_row) for r in got)


def varied(seed=1):
    rng = random.Random(seed)
    rows = texts(seed)
    for t in list(rows):
        if t and rng.random() < 0.5:
            rows.append("  " + t.replace(" ", rng.choice(["\n", "  ", "\t"])))
        if t and rng.random() < 0.2:
            rows.append(t[:-1] + "?")
    return rows


def test_against_plain_groups(spark):
    rows = varied()
    check(spark, rows, [(7 * i) % 1009 for i in range(len(rows))], extra=True)


def test_edges(spark):
    check(spark, ["a b", "ab ", "a b", None, "", "\x0b \n"], [5, 5, 5, None, None, 3])
    assert equal_texts(frame(spark, [])).count() == 0


def test_hash_clashes_do_not_join_documents(spark, monkeypatch):
    import sys
    from pyspark import cloudpickle

    monkeypatch.setattr(chunk_recipes, "xxh64_intdigest", lambda part, seed=0: 1234567)
    cloudpickle.register_pickle_by_value(chunk_recipes)  # workers get the weak hash
    try:
        rows = ["aaaa", "bbbb", "aaaa", "a aaa", "cccc", "ccc"]
        check(spark, rows, list(range(6)))
    finally:
        cloudpickle.unregister_pickle_by_value(chunk_recipes)


def test_cuts_move_with_the_content():
    rng = random.Random(1)
    data = bytes(rng.randrange(256) for _ in range(60_000))
    a, b = cut_points(data), cut_points(b"inserted" + data)
    assert {x + 8 for x in a[2:]} <= set(b)
    assert cut_points(b"\0" * 200_000)[-1] == 200_000 and max(y - x for x, y in zip([0, *a], a)) <= 1 << 16
