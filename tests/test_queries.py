"""Queries against their SQL on the smallest tables, streams against batches, inputs and outputs."""

import glob
import os

import pytest
from pyspark.sql import functions as F

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="no test tables")

CHECKED = ["q_iceberg_entry", "q_peer_lists", "q_step_prev", "q_series_by_probes_prev_rank", "q_sig_point_predictive", "q_sig_shape", "q_topk_shared", "q_topk_depth_4", "q_worked_example", "q_rendered", "q_correlation", "q_surprise", "q_stream_equals_batch", "q_search_space", "q_peer_cube_size"]


def test_entry_names_match():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_sql(spark, name):
    import duckdb

    from cubefind.queries import QUERIES, SQL

    db = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        db.sql(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM read_parquet('{f}')")
    want = db.sql(SQL[name])
    got = QUERIES[name](spark, SF)
    names = sorted(want.columns)
    assert sorted(got.columns) == names
    plain = lambda rows: sorted(repr(tuple(x + 0.0 if isinstance(x, float) else x for x in r)) for r in rows)
    assert plain(got.select(*names).collect()) == plain(want.select(*names).fetchall())


def test_planted_effects_are_found(spark):
    from cubefind.model import Dataset, Dim, Measure
    from cubefind.plans.search import find

    rows = spark.range(6000).select((F.col("id") % 7).cast("int").alias("year"), F.concat(F.lit("b"), (F.col("id") / 7).cast("int") % 12).alias("brand"), F.concat(F.lit("t"), (F.col("id") / 84).cast("int") % 5).alias("kind"), (F.xxhash64("id") % 100 + 200).cast("int").alias("m"))
    uplift = F.when((F.col("brand") == "b3") & (F.col("year") == 4), F.col("m") * 5).when(F.col("kind") == "t2", F.col("m") + 150 * F.col("year")).otherwise(F.col("m"))
    ds = Dataset(rows.withColumn("m", uplift), [Dim("year", ordinal=True), Dim("brand"), Dim("kind")], Measure("m"))
    found = find(ds, k=400).collect()
    assert any(r.cell == {"brand": "b3"} and r.axis == "year" and r.type == "first" and r.subject == "4" and r.significance > 0.95 for r in found)
    assert any(r.cell == {"kind": "t2"} and r.axis == "year" and r.type == "trend" and r.direction == "rising" and r.significance > 0.9 for r in found)


def test_windows_of_a_stream_equal_a_batch(spark):
    from cubefind.streaming.maintain import sessions, windowed

    events = spark.read.parquet(f"{SF}/events.parquet")
    batch = windowed(events, "ts", ["event_type"], F.col("value"))
    stream = windowed(spark.readStream.schema(events.schema).parquet(SF, pathGlobFilter="events.parquet"), "ts", ["event_type"], F.col("value"))
    query = stream.writeStream.format("memory").queryName("windows_seen").outputMode("complete").trigger(availableNow=True).start()
    query.awaitTermination()
    assert sorted(map(repr, spark.table("windows_seen").collect())) == sorted(map(repr, batch.collect()))
    assert sessions(events, "ts", "user_id").agg(F.sum("n")).first()[0] == events.count()
    assert windowed(events, "ts", ["event_type"], F.col("value"), slide="6 hours").count() > batch.count()


def test_streams_of_folders_and_of_nothing(spark, tmp_path):
    from cubefind.streaming.maintain import maintain_from_parquet

    events = spark.read.parquet(f"{SF}/events.parquet")
    rows = lambda df: sorted(map(repr, df.collect()))
    want = rows(maintain_from_parquet(spark, f"{SF}/events.parquet"))
    events.repartition(3).write.parquet(f"{tmp_path}/events.parquet")
    assert rows(maintain_from_parquet(spark, f"file://{tmp_path}/events.parquet")) == want
    events.where("false").coalesce(1).write.parquet(f"{tmp_path}/none.parquet")
    assert rows(maintain_from_parquet(spark, f"{tmp_path}/none.parquet")) == []


def test_repeated_batches_count_once(spark, tmp_path):
    from cubefind.model import Measure
    from cubefind.plans.search import Options, Search
    from cubefind.operators.cube import build_cube, total_of
    from cubefind.streaming.maintain import EVENT_DIMS, BaseCuboid

    events = spark.read.parquet(f"{SF}/events.parquet")
    cuboid = BaseCuboid(spark, EVENT_DIMS, Measure("value"), f"file://{tmp_path}")
    cuboid.add(events.where("event_id % 2 = 0"), 0)
    cuboid.add(events.where("event_id % 2 = 1"), 1)
    cuboid.add(events.where("event_id % 2 = 1"), 1)
    enc = cuboid.encode()
    cube = build_cube(enc).persist()
    assert float(total_of(cube)) == float(events.agg(F.sum(F.col("value").cast("decimal(18,2)"))).first()[0])
    assert Search(enc, cube, total_of(cube)).find(Options(k=3)).count() == 3


def test_stored_cubes_and_user_files(spark, tmp_path):
    from cubefind.model import Dataset, Measure, encode
    from cubefind.operators.cube import build_cube
    from cubefind.plans.search import find
    from cubefind.render import render
    from cubefind.sources import io

    orders = io.load(spark, SF, "orders").select("o_orderstatus", "o_orderpriority", F.year("o_orderdate").alias("y"), "o_totalprice")
    orders.write.csv(f"{tmp_path}/o", header=True)
    again = io.read_user(spark, f"{tmp_path}/o", "csv")
    ds = Dataset.infer(again, Measure("o_totalprice"), max_domain=50)
    assert {d.name for d in ds.dims} == {"o_orderstatus", "o_orderpriority", "y"} and [d.ordinal for d in ds.dims if d.name == "y"] == [True]
    enc = encode(ds)
    cube = build_cube(enc)
    io.save_cube(cube, f"{tmp_path}/cube", enc.codes)
    assert sorted(map(repr, io.load_cube(spark, f"{tmp_path}/cube").select(cube.columns).collect())) == sorted(map(repr, cube.collect()))
    found = render(find(ds, k=3))
    io.save_findings(found, f"{tmp_path}/found", "json")
    assert spark.read.json(f"{tmp_path}/found").count() == 3
    with pytest.raises(ValueError):
        io.read_user(spark, "x", "xml")


def test_only_named_columns_are_read(spark):
    from cubefind.workloads import dataset, lines

    plan = dataset(spark, SF, lines("year", 3)).facts._jdf.queryExecution().executedPlan().toString()
    assert "l_comment" not in plan and "l_tax" not in plan and "p_retailprice" not in plan


def test_experiments_have_rows(spark):
    from cubefind import workloads
    from cubefind.queries import D3

    measured = workloads.vary_k(spark, SF, D3, (1, 5))
    assert measured.count() == 6 and workloads.speed_ups(measured).where("speed_up >= 1").count() == 6
    assert set(workloads.growth_of(measured)) == set(workloads.METHODS)
    assert workloads.breakdown(spark, SF, ds=(2,)).count() == 4
