from contextlib import contextmanager

from py4j.clientserver import ClientServerConnection

from cubefind.model import Dataset, Dim, Measure
from cubefind.operators.significance import _cases, findings_of
from cubefind.operators.thin import Packing
from cubefind.plans.grid import Grid
from cubefind.plans.search import Options, Search


@contextmanager
def calls(monkeypatch):
    """How often the JVM is called, without what Python frees."""
    made = []
    send = ClientServerConnection.send_command

    def counted(self, command):
        if not command.startswith("m\n"):
            made.append(command)
        return send(self, command)

    with monkeypatch.context() as m:
        m.setattr(ClientServerConnection, "send_command", counted)
        yield made


def test_expressions_take_few_calls_whatever_the_dimensions(spark, monkeypatch):
    names = [f"c{i + 1}" for i in range(11)]
    grid, packing = Grid(names, [9] * 11), Packing([9] * 11)
    frame = spark.range(1).withColumnRenamed("id", "cell")
    with calls(monkeypatch) as made:
        grid.opened(frame)
    assert len(made) < 60
    with calls(monkeypatch) as made:
        grid.gid()
        grid.cell()
        packing.pack(names, "g")
    assert len(made) < 40


def test_later_waves_do_not_build_the_tests_anew(spark, monkeypatch):
    data = [(y, b, (y * 7 + i * 3) % 11 + 1) for y in range(6) for i, b in enumerate("pqrst")]
    ds = Dataset(spark.createDataFrame(data, "y int, b string, m int"), [Dim("y", ordinal=True), Dim("b")], Measure("m"))
    search = Search.prepare(ds)
    first = [tuple(r) for r in search.find(Options()).collect()]
    sums = spark.sql("select 0 as axis, 1 as node, 5L as n, 1D top, 1D low, 1 top_at, 1 low_at, 1D sx, 1D sxx, 1D st, 1D stt, 1D stx, 1D sa, 1D fxz, 1D fzz, 1D fz, 1D lxz, 1D lzz, 1D lz")
    _cases.cache_clear()
    counts = []
    for _ in range(2):
        with calls(monkeypatch) as made:
            findings_of(sums, ["axis", "node"], [0])
        counts.append(len(made))
    assert counts[1] < counts[0] / 2
    assert [tuple(r) for r in search.find(Options()).collect()] == first
    search.release()
