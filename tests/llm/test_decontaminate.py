import re
import string

from cubefind.llm.decontaminate import clean_documents, contamination
from tests.llm.fixtures import frame, texts

LOWER = str.maketrans(string.ascii_uppercase, string.ascii_lowercase)


def words(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate(LOWER))


def brute(rows, items, size=10):
    windows = {}
    for name, t in items:
        w = words(t)
        for i in range(max(1, len(w) - size + 1) if w else 0):
            windows.setdefault(tuple(w[i : i + size]), set()).add(name)
    sizes = {len(k) for k in windows}
    out = []
    for t in rows:
        w, hit, found = words(t), set(), set()
        for n in sizes:
            for i in range(len(w) - n + 1):
                have = windows.get(tuple(w[i : i + n]))
                if have is not None:
                    hit.update(range(i, i + n))
                    found |= have
        out.append((len(w), len(hit), tuple(sorted(str(x) for x in found if x is not None))))
    return out


def check(spark, rows, items, **kw):
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = contamination(frame(spark, rows, **kw), bench).collect()
    assert sorted((r.n_words, r.n_hit, tuple(r["items"])) for r in got) == sorted(brute(rows, items))
    return got


def items_from(rows):
    some = [words(r) for r in rows if r and len(words(r)) > 40]
    items = [(i, " ".join(w[5 : 5 + 8 + 3 * i]).upper() + "!") for i, w in enumerate(some[:12])]
    return items + [(90, some[3][0]), (91, some[5][1] + ", " + some[5][2]), (92, ""), (93, None), (94, "no such words anywhere here at all my dear friend yes"), (None, some[1][3])]


def test_against_all_windows(spark):
    rows = texts()
    items = items_from(rows)
    rows += ["x " + items[4][1], items[5][1] + " " + items[5][1], "a " * 50 + "b"]
    got = check(spark, rows, items, extra=True)
    assert sum(r.n_hit > 0 for r in got) > 5


def test_blocks_unite(spark):
    rows = texts()
    items = items_from(rows)
    bench = spark.createDataFrame(items, "item_id long, text string")
    docs = frame(spark, rows)
    one = {(r.row_id, r.n_hit, tuple(r["items"])) for r in contamination(docs, bench).collect()}
    many = {(r.row_id, r.n_hit, tuple(r["items"])) for r in contamination(docs, bench, block=20).collect()}
    assert one == many


def test_clean_and_edges(spark):
    rows = texts()
    items = items_from(rows)
    bench = spark.createDataFrame(items, "item_id long, text string")
    docs = frame(spark, rows, extra=True)
    left = clean_documents(docs, bench)
    assert left.columns == docs.columns
    assert sorted(r.doc_id for r in left.collect()) == [i for i, b in enumerate(brute(rows, items)) if not b[1]]
    check(spark, ["same", "same", None], [(1, "same"), (1, "same")], ids=[1, 1, None])
    check(spark, ["a b"], [])
    assert contamination(frame(spark, []), bench).count() == 0
