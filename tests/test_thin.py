from itertools import combinations

import pytest

from cubefind.model import Dataset, Dim, Measure, encode
from cubefind.operators import thin
from cubefind.operators.cube import build_cube
from cubefind.plans.search import Options, Search


def rows_of(df):
    return sorted(tuple(r) for r in df.collect())


def given(spark, agg="sum"):
    data = [(i % 9, "xyz"[i * i % 3], "pq"[i % 8 // 7], i * 7 % 5, i % 40, (i * 37 % 101) + 1) for i in range(600)]
    dims = [Dim("t", ordinal=True), Dim("a"), Dim("b"), Dim("c"), Dim("n")]
    return Dataset(spark.createDataFrame(data, "t int, a string, b string, c int, n int, m int"), dims, Measure("m", agg))


def needed(cube, d, share, depth):
    """By the definition: big parents, an axis that may leave them, and at most depth - 1 further dimensions opened."""
    total = float(next(r[d + 1] for r in cube if r[0] == 0))
    big = {r[: d + 1] for r in cube if float(r[d + 1]) >= total * share}
    groupings = {r[0] for r in big}
    opened = lambda r, t: (r[0] - sum(1 << (d - 1 - i) for i in t), *(0 if i in t else r[i + 1] for i in range(d)))

    def keeps(r):
        fixed = [i for i in range(d) if r[i + 1]]
        ways = [t for k in range(1, depth + 1) for t in combinations(fixed, k) if any(r[0] - (1 << (d - 1 - a)) in groupings for a in t)]
        return r[: d + 1] in big or any(opened(r, t) in big for t in ways)

    return [r for r in cube if keeps(r)]


@pytest.mark.parametrize("agg,share,depth", [("sum", 0.3, 2), ("count", 0.15, 3), ("avg", 0.3, 1)])
def test_the_thin_cube_holds_just_what_heavy_peer_sets_read(spark, agg, share, depth):
    enc = encode(given(spark, agg))
    whole = build_cube(enc)
    cube = rows_of(whole)
    made = build_cube(enc, "levels", min_share=share, depth=depth)
    assert rows_of(made) == needed(cube, 5, share, depth) and len(needed(cube, 5, share, depth)) < len(cube)
    assert [(f.name, f.dataType) for f in made.schema] == [(f.name, f.dataType) for f in whole.schema]


def test_large_sums_and_many_big_cells_give_the_same_findings(spark, monkeypatch):
    ds = given(spark)
    found = lambda: [tuple(r)[:-3] for r in Search.prepare(ds, min_percent=30).find_rows(Options(k=50, min_percent=30))]
    want = found()
    assert want and want == [tuple(r)[:-3] for r in Search.prepare(ds).find_rows(Options(k=50, min_percent=30))]
    monkeypatch.setattr(thin, "WORD", 2)  # several numbers hold the bits
    assert found() == want
    monkeypatch.setattr(thin, "MOST_BIG", 3)  # too many to name: the levels are joined
    assert found() == want


def test_sums_beyond_a_bigint_stay_exact(spark):
    data = [(a, b, "9000000000000000.01") for a in "xy" for b in "pq" for _ in range(3)]
    ds = Dataset(spark.createDataFrame(data, "a string, b string, m string"), [Dim("a"), Dim("b")], Measure("cast(m as decimal(18, 2))"))
    enc = encode(ds)
    assert rows_of(build_cube(enc, "levels", min_share=0.2)) == rows_of(build_cube(enc))


def test_groupings_are_summed_from_wider_ones_once():
    sizes = [5, 5, 3, 400, 7]
    wanted = sorted({b | 1 << i for b in (0, 1, 2, 3, 7) for i in range(5)})
    plan = thin.roll_ups(wanted, sizes, 100_000)
    assert sorted(g for _, parts in plan for g in parts) == wanted and all(g & u == g for u, parts in plan for g in parts)
    assert len(plan) < len(wanted) / 3
