import math
import zlib
from collections import Counter

from cubefind.llm.kneser_ney import discounts, fold, train_and_score
from tests.llm.fixtures import frame, texts

import numpy as np


def tokens(t):
    return (t or "").encode().lower().split() + ["</s>"]


def brute(rows, ids):
    held = [zlib.crc32(("" if i is None else str(i)).encode()) % 7 == 2 for i in ids]
    uni, pair = Counter(), Counter()
    for t, h in zip(rows, held):
        if not h:
            w = tokens(t)
            uni.update(w)
            pair.update(zip(["<s>"] + w, w))
    n, v = sum(uni.values()), len(uni)
    follow, ctx, kinds = Counter(b for _, b in pair), Counter(), {}
    for (a, _), c in pair.items():
        ctx[a] += c
        kinds.setdefault(a, Counter())[min(c, 3)] += 1
    tally = lambda x: np.array([sum(1 for c in x.values() if c == k) for k in (1, 2, 3, 4)] + [sum(1 for c in x.values() if c > 2)])
    d1, d2 = [0.0, *discounts(tally(follow))], [0.0, *discounts(tally(pair))]
    total = len(pair)
    out = []
    for t, h in zip(rows, held):
        w = tokens(t)
        base = sum(math.log10((uni[x] + 1) / (n + v + 1)) for x in w)
        s = 0.0
        for a, b in zip(["<s>"] + w, w):
            if total:
                left = sum(d1[min(c, 3)] for c in follow.values()) / total
                low = max(follow[b] - d1[min(follow[b], 3)], 0) / total + left / (v + 1)
            else:
                low = 1 / (v + 1)
            p = low
            if ctx[a]:
                p = max(pair[a, b] - d2[min(pair[a, b], 3)], 0) / ctx[a] + sum(d2[k] * m for k, m in kinds[a].items()) / ctx[a] * low
            s += math.log10(p)
        out.append((h, len(w), sum(uni[x] > 0 for x in w), n, base, s))
    return out


def check(spark, rows, ids, **kw):
    got = train_and_score(frame(spark, rows, ids, **kw), fold(7, 2)).collect()
    want = sorted(brute(rows, ids), key=lambda r: (r[1], r[4], r[5]))
    got = sorted(((r.held_out, r.n_tokens, r.n_known, r.train_tokens, r.base_score, r.score) for r in got), key=lambda r: (r[1], r[4], r[5]))
    assert len(got) == len(want)
    for a, b in zip(got, want):
        assert a[:4] == b[:4] and math.isclose(a[4], b[4], rel_tol=1e-9) and math.isclose(a[5], b[5], rel_tol=1e-6), (a, b)


def test_against_plain_counts(spark):
    rows = texts()
    check(spark, rows, list(range(len(rows))), extra=True)


def test_edges(spark):
    check(spark, ["a b", "a b", None], [None, 5, 5])
    assert train_and_score(frame(spark, []), fold(7, 2)).count() == 0


def test_common_first_words_are_dealt_and_added_up(spark, monkeypatch):
    import cubefind.llm.kneser_ney as k

    original = max
    monkeypatch.setattr(k, "max", lambda a, b: original(1, b // 8) if a == 50_000 else original(a, b), raising=False)
    rows = texts(3)
    check(spark, rows, list(range(len(rows))))
