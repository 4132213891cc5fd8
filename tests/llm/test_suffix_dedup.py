from collections import Counter

from cubefind.llm.suffix_dedup import remove_repeats
from tests.llm.fixtures import frame, texts


def brute(rows, span):
    data = [(t or "").encode() for t in rows]
    seen = Counter(d[i : i + span] for d in data for i in range(len(d) - span + 1))
    out = []
    for d in data:
        gone = bytearray(len(d))
        for i in range(len(d) - span + 1):
            if seen[d[i : i + span]] > 1:
                gone[i : i + span] = b"\1" * span
        spans, i = [], 0
        while i < len(d):
            if gone[i]:
                j = i
                while j < len(d) and gone[j]:
                    j += 1
                spans.append((i, j))
                i = j
            else:
                i += 1
        out.append((len(d), spans, bytes(b for b, g in zip(d, gone) if not g)))
    return out


def check(spark, rows, ids, span=200, **kw):
    got = remove_repeats(frame(spark, rows, ids, **kw), span).collect()
    have = sorted((r.n_bytes, [(s.start, s.end) for s in r.spans], bytes(r.kept)) for r in got)
    assert have == sorted(brute(rows, span))


def test_against_all_windows(spark):
    rows = texts()
    rows += [rows[3][:100] + " edited " + rows[3][100:], "pre " + (rows[7] or ""), (rows[14] or "")[5:], "zz" * 300, "abcabcabc" * 60]
    check(spark, rows, list(range(len(rows))), extra=True)


def test_short_span_and_random_alphabet(spark):
    import random

    rng = random.Random(4)
    for seed in range(2):
        base = "".join(rng.choice("ab ") for _ in range(3000))
        rows = [base[i : i + rng.randint(10, 900)] + "".join(rng.choice("ab ") for _ in range(rng.randint(0, 300))) for i in range(0, 2800, 90)]
        check(spark, rows, list(range(len(rows))), span=48)


def test_edges(spark):
    check(spark, ["q" * 300, "q" * 300, None, ""], [1, 1, None, 2])
    assert remove_repeats(frame(spark, [])).count() == 0
