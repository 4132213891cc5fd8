from cubefind.counters import Counters
from cubefind.model import Dataset, Dim, Measure
from cubefind.plans import search as plans
from cubefind.plans.search import Options, Search


def test_exhaustive_asks_an_axis_at_a_time(spark):
    data = [(i % 9, "xyz"[i * i % 3], "pq"[i % 8 // 7], i * 7 % 5, i % 40, (i * 37 % 101) + 1) for i in range(600)]
    dims = [Dim("t", ordinal=True), Dim("a"), Dim("b"), Dim("c"), Dim("n")]
    search = Search.prepare(Dataset(spark.createDataFrame(data, "t int, a string, b string, c int, n int, m int"), dims, Measure("m")))
    counters = Counters()
    got = search.find_rows(Options(method="exhaustive"), counters)
    assert [w["axes"] for w in counters.waves] == [[0], [1], [2], [3], [4]]
    assert [tuple(r)[:-3] for r in got] == [tuple(r)[:-3] for r in search.find_rows(Options())]


def test_members_along_a_large_domain_ask_together(spark, monkeypatch):
    data = [(i % 3, i % 50, (i * 37 % 101) + 1) for i in range(600)]
    search = Search.prepare(Dataset(spark.createDataFrame(data, "a int, n int, m int"), [Dim("a"), Dim("n")], Measure("m")))
    asked, real = [], plans.by_asking
    monkeypatch.setattr(plans, "by_asking", lambda *args: asked.append(args[-1]) or real(*args))
    want = [tuple(r)[:-3] for r in search.find_rows(Options(method="bounded"))]
    monkeypatch.setattr(plans, "ASK_TOGETHER", 40)
    assert [tuple(r)[:-3] for r in search.find_rows(Options(method="bounded"))] == want
    assert True in asked and asked[0] is False
    asked.clear()
    search.find_rows(Options(method="bounded", share_within=False))
    assert True not in asked
