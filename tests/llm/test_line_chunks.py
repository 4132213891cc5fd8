import random
from collections import Counter

from cubefind.llm.line_chunks import line_chunks, remove_repeated_lines
from tests.llm.fixtures import frame, texts, words


def documents():
    out = []
    for i, t in enumerate(texts(2)):
        if t and len(t) > 300:
            w = t.split()
            t = "\n".join(" ".join(w[k : k + 12]) for k in range(0, len(w), 12))
        out.append(t)
    block = "\n".join(f"shared line number {k} of a licence that many carry" for k in range(14))
    for i in range(0, 40, 5):
        out[i] = (out[i] or "") + "\n" + block + f"\nown end {i}"
    return out


def brute(rows, ids):
    order = sorted(range(len(rows)), key=lambda k: (ids[k] is None, ids[k] or 0, k))
    seen = Counter(c[3] for t in rows if t is not None for c in line_chunks(t.encode()) if c[0])
    used, out = set(), {}
    for k in order:
        if rows[k] is None:
            out[k] = None
            continue
        stay = []
        for key, _, _, part in line_chunks(rows[k].encode()):
            if key and seen[part] > 1:
                if part in used:
                    continue
                used.add(part)
            stay.append(part)
        out[k] = b"\n".join(stay).decode()
    return [out[k] for k in range(len(rows))]


def test_against_plain_counts(spark):
    rows = documents()
    ids = list(range(len(rows)))
    docs = frame(spark, rows, ids, extra=True)
    got = remove_repeated_lines(docs)
    assert got.columns == [*docs.columns, "lines_seen", "lines_removed"]
    have = {r.doc_id: r.text for r in got.collect()}
    want = brute(rows, ids)
    assert have == dict(zip(ids, want))
    assert sum(len(t or "") for t in want) < sum(len(t or "") for t in rows)
    last = [t.count("shared line number") for t in want[5:40:5]]
    assert sum(last) < 14 * len(last) / 2  # most of the repeated passage goes


def test_unrepeated_text_is_untouched(spark):
    rows = ["a\n\n\nb", "\n\n\n\n", "\n\n\n\n", "one\r\ntwo", "", None]
    got = {r.doc_id: r.text for r in remove_repeated_lines(frame(spark, rows)).collect()}
    assert got == dict(enumerate(rows))


def test_repeated_rows_and_null_ids(spark):
    t = "\n".join(f"line {i} words" for i in range(12))
    got = sorted(((r.doc_id is None, r.doc_id or 0), len(r.text)) for r in remove_repeated_lines(frame(spark, [t, t, t], [None, 4, 4])).collect())
    assert sorted(n for _, n in got)[-1] == len(t) and got[-1][1] < len(t)
    assert remove_repeated_lines(frame(spark, [])).count() == 0


def planted(lines, size, copies=20):
    """Texts of distinct lines, one passage of `lines` lines of `size` words in each; the passage's lines."""
    rng = random.Random(lines)
    passage = [" ".join(words(rng, size)) for _ in range(lines)]
    out = []
    for _ in range(copies):
        own = [" ".join(words(rng, rng.randint(10, 40))) for _ in range(8)]
        at = rng.randint(1, 7)
        out.append("\n".join(own[:at] + passage + own[at:]))
    return out, passage


def test_repeated_passages_go_whole_and_own_lines_stay(spark):
    for lines, size in ((1, 60), (2, 30), (4, 27), (6, 27)):
        rows, passage = planted(lines, size)
        got = [r.text.split("\n") for r in remove_repeated_lines(frame(spark, rows)).orderBy("doc_id").collect()]
        assert got[0] == rows[0].split("\n")
        for have, row in zip(got[1:], rows[1:]):
            assert have == [x for x in row.split("\n") if x not in passage]
