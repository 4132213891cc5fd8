import random

import numpy as np
import pytest
import xxhash

from cubefind.llm.simhash import anchors_of, components, links, near_duplicates
from tests.llm.fixtures import frame, texts


def brute_fp(t):
    w = (t or "").encode().lower().split()
    if not w:
        return 0
    s = [b" ".join(w[i : i + 3]) for i in range(max(1, len(w) - 2))]
    h = [xxhash.xxh64_intdigest(x, 42) for x in s]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute(rows, ids):
    fps = [brute_fp(t) for t in rows]
    up = list(range(len(rows)))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= 2:
                up[root(i)] = root(j)
    least = {}
    for i, d in enumerate(ids):
        if d is not None:
            least[root(i)] = min(d, least.get(root(i), d))
    return sorted((str(d), f"{f:016x}", str(least.get(root(i)))) for i, (d, f) in enumerate(zip(ids, fps)))


def check(spark, rows, ids, **kw):
    got = near_duplicates(frame(spark, rows, ids, **kw)).collect()
    assert sorted((str(r.doc_id), r.fingerprint, str(r.component_id)) for r in got) == brute(rows, ids)


def test_against_all_pairs(spark):
    rows = texts()
    long = rows[-9] if rows[-9] else rows[0]
    rng = random.Random(2)
    for _ in range(30):
        w = long.split()
        w[rng.randrange(len(w))] = "edit%d" % rng.randrange(5)
        rows.append(" ".join(w))
    check(spark, rows, [7 * i % 1009 for i in range(len(rows))], extra=True)


def test_edges(spark):
    check(spark, ["a b c d", "a b c d", None, "", "x"], [None, 5, 5, 2, None])
    check(spark, [None, ""], [None, None])
    assert near_duplicates(frame(spark, [])).count() == 0


@pytest.mark.parametrize("most", [1, 2, 3])
def test_every_close_pair_meets_at_a_home(most):
    rng = np.random.default_rng(5)
    x = rng.integers(0, 2**63, 300, dtype=np.uint64)
    y = x.copy()
    for k in range(len(y)):
        for b in rng.choice(64, size=rng.integers(0, most + 1), replace=False):
            y[k] ^= np.uint64(1) << np.uint64(b)
    who, anchor, home = anchors_of(x, most)
    homes = dict(zip(who[home].tolist(), anchor[home].tolist()))
    assert len(homes) == home.sum() == 300
    who, anchor, _ = anchors_of(y, most)
    have = set(zip(who.tolist(), anchor.tolist()))
    assert all((k, homes[k]) in have for k in range(300))
    assert len(have) == len(who)


def test_links_and_components_of_dense_and_chained_fingerprints(spark):
    rng = random.Random(3)
    base = rng.getrandbits(63)
    fps = {base ^ (1 << a) ^ (1 << b) for a in range(40) for b in range(12)}
    x = rng.getrandbits(63)
    for i in range(60):  # a chain
        x ^= 1 << (i % 61)
        x ^= 1 << ((7 * i) % 61)
        fps.add(x)
    fps = sorted(fps)
    df = spark.createDataFrame([(0, f) for f in fps], "k int, fp long")
    got = {(r.a, r.b) for r in links(df, 2).collect()}
    want = {(a, b) for i, a in enumerate(fps) for b in fps[i + 1 :] if (a ^ b).bit_count() <= 2}
    assert got == want
    roots = {r.node: r.root for r in components(spark.createDataFrame(sorted(want), "a long, b long")).collect()}
    up = {f: f for f in fps}

    def root(v):
        while up[v] != v:
            v = up[v]
        return v

    for a, b in want:
        p, q = root(a), root(b)
        up[max(p, q)] = min(p, q)
    assert {f: roots.get(f, f) for f in fps} == {f: root(f) for f in fps}


def brute_tables(t, tables=4):
    from cubefind.llm.shared import mix

    w = (t or "").encode().lower().split()
    s = [b" ".join(w[i : i + 3]) for i in range(max(1, len(w) - 2))] if w else []
    h = [xxhash.xxh64_intdigest(x, 42) for x in s]
    out = [brute_fp(t)]
    for k in range(1, tables):
        # the same majority over mixed hashes; mixed values are read in memory order
        m = [int.from_bytes(int(x).to_bytes(8, "little"), "big") for x in mix(np.array(h, np.uint64) + np.uint64(k))]
        out.append(sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in m) > len(m)) if m else 0)
    return out


def kept_by_brute(rows, ids):
    fps = [brute_tables(t) for t in rows]
    up = list(range(len(rows)))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            if any((a ^ b).bit_count() <= 2 for a, b in zip(fps[i], fps[j])):
                up[root(i)] = root(j)
    groups = {}
    for i, d in enumerate(ids):
        groups.setdefault(root(i), []).append((d is None, d or 0))
    return sorted(str(None if g[0] else g[1]) for g in map(min, groups.values()))


def test_keep_one(spark):
    from cubefind.llm.simhash import keep_one

    rows = texts() + ["same text here again", "same text here again"]
    rng = random.Random(6)
    long = next(t for t in rows if t and len(t.split()) > 250).split()
    edited = []
    for _ in range(20):
        w = list(long)
        w[rng.randrange(len(w))] = "edit%d" % rng.randrange(99)
        edited.append(" ".join(w))
    rows += edited
    ids = [(7 * i) % 1009 for i in range(len(rows))]
    docs = frame(spark, rows, ids, extra=True)
    got = keep_one(docs)
    assert got.columns == docs.columns
    left = sorted(str(r.doc_id) for r in got.collect())
    assert left == kept_by_brute(rows, ids)
    assert sum(str(i) in left for i in ids[-20:]) <= 3  # nearly all copies with one word changed go
    assert keep_one(frame(spark, ["x", "x", None], [3, 3, None])).count() == 2
    assert keep_one(frame(spark, [])).count() == 0


def test_covers_with_further_bits_find_the_same_links(spark):
    from cubefind.llm.simhash import anchors_of, links

    rng = random.Random(9)
    fps = [rng.getrandbits(64) for _ in range(60)]
    for f in fps[:40]:
        for _ in range(3):
            fps.append(f ^ sum(1 << b for b in rng.sample(range(64), rng.randint(1, 4))))
    fps = sorted({f - (1 << 64) if f >> 63 else f for f in fps})
    table = spark.createDataFrame([(0, f) for f in fps], "k int, fp long").cache()
    want = {(a, b) for a in fps for b in fps if a < b and ((a ^ b) & (2**64 - 1)).bit_count() <= 2}
    for extra in (0, 5, 18):
        got = [(r.a, r.b) for r in links(table, 2, extra).collect()]
        assert len(got) == len(set(got)) and set(got) == want
    who, anchor, home = anchors_of(np.array(fps[:1], np.int64).view(np.uint64), 2, 6)
    assert home.sum() == 1 and len(set(anchor.tolist())) == len(anchor) < 200
