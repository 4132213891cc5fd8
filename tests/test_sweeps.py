import os

import pytest

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="no test tables")


def test_breakdown_reaches_ten_dimensions(spark):
    from cubefind import workloads

    assert {r.dims for r in workloads.breakdown(spark, SF, ds=(6, 10)).collect()} == {6, 10}


def test_methods_find_the_same_at_every_k(spark):
    from cubefind import workloads

    rows = workloads.vary_k(spark, SF, workloads.Input(workloads.LINES, (workloads.SHIP_YEAR, workloads.FLAG, workloads.STATUS))).collect()
    assert {(r.method, r.value) for r in rows} == {(m, k) for m in workloads.METHODS for k in (1, 10, 20, 50, 100)}
    assert len({(r.value, r.findings, r.best, r.last) for r in rows}) == 5
