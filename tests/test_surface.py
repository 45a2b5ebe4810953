"""Files, functions, streams, and the driver's contract."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from treebasin.functions import udfs
from treebasin.sources import fixtures, readers
from treebasin.streaming import ingest


def test_laser_files(spark, tmp_path):
    x, y, z = np.arange(10), np.arange(10) - 5, np.arange(10) * 100
    path = tmp_path / "a.laser"
    path.write_bytes(readers.laser_bytes(x, y, z, np.full(10, 5)))
    spark.dataSource.register(readers.LaserSource)
    want = sorted(zip([0] * 10, range(10), x.tolist(), y.tolist(), z.tolist(), [5] * 10, strict=True))
    split = spark.read.format("laser").option("records", "3").load(str(path))
    assert sorted(map(tuple, split.collect())) == want
    assert sorted(map(tuple, readers.read_laser_store(spark, str(path)).collect())) == want
    (tmp_path / "b.laser").write_bytes(readers.laser_bytes(x, y, z, np.full(10, 2)))
    both = readers.read_laser_store(spark, str(tmp_path)).collect()
    assert len({r.pid for r in both}) == len(both) == 20 and {(r.area_id, r.cls) for r in both} == {(0, 5), (1, 2)}
    second = spark.read.format("laser").option("area", "1").load(str(tmp_path / "b.laser")).collect()
    assert sorted(map(tuple, second)) == sorted(tuple(r) for r in both if r.area_id == 1)


def test_bad_text_lines_are_kept_aside(spark, tmp_path):
    (tmp_path / "a.csv").write_text("0,1,0.5,-1.25,2.0\nnot a line\n")
    rows = readers.read_xyz(spark, str(tmp_path / "a.csv")).collect()
    assert {(r.pid, r.x, r.y, r.z) for r in rows if r._bad is None} == {(1, 500, -1250, 2000)} and sum(r._bad is not None for r in rows) == 1


def test_trees_as_features(spark, sf, tmp_path):
    t = fixtures.field_trees(spark, sf).select("area_id", F.col("tree_id").alias("seg"), "x", "y", "height")
    readers.write_trees(t, str(tmp_path / "t"))
    back = spark.read.json(str(tmp_path / "t"))
    assert back.count() == t.count() and back.first().type == "Feature"


def test_functions(spark, sf):
    assert udfs.hull_area([0, 2, 2, 0, 1], [0, 0, 2, 2, 1]) == 4
    udfs.install(spark, sf)
    assert spark.sql("SELECT count(*) AS n FROM neighbour_cells(-1, 0, 500)").first().n == 9
    assert spark.sql("SELECT grid_cell(-1, 500) AS c").first().c == -1
    areas = spark.sql("SELECT tree_id, crown_area(x, y) AS a FROM forest_points GROUP BY tree_id").collect()
    assert all(r.a > 0 for r in areas)


@pytest.fixture
def events(spark, sf, tmp_path):
    table = fixtures.table(spark, sf, "events")
    table.repartition(3).write.parquet(str(tmp_path / "in"))
    return ingest.event_stream(spark, str(tmp_path / "in"), table.schema), table.withColumn("ts", F.col("ts").cast("timestamp")), tmp_path


def _run(stream, tmp_path, mode, name):
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return q


def test_streams_equal_their_batch_twins(spark, events):
    stream, table, tmp = events
    _run(ingest.tile_counts(stream), tmp, "complete", "tumbling")
    assert {tuple(r) for r in spark.table("tumbling").collect()} == {tuple(r) for r in ingest.tile_counts(table).collect()}
    _run(ingest.flight_lines(stream), tmp, "complete", "sessions")
    assert {tuple(r) for r in spark.table("sessions").collect()} == {tuple(r) for r in ingest.flight_lines(table).collect()}


def test_overlap_dirty_tiles_and_late_rows(spark, events):
    stream, table, tmp = events
    _run(ingest.without_overlap(stream, "60 days"), tmp, "append", "unique_rows")
    assert spark.table("unique_rows").count() == table.select("event_id").distinct().count()
    _run(ingest.dirty_tiles(stream), tmp, "update", "dirty")
    last = spark.table("dirty").groupBy("tile").agg(F.max("total").alias("n")).agg(F.sum("n")).first()[0]
    assert last == table.count()
    _run(ingest.tile_counts(stream, "1 hour"), tmp, "append", "closed")
    assert spark.table("closed").count() <= ingest.tile_counts(table).count()


def test_contract():
    import __spark_entry__ as e

    queries, sql = e.queries(), e.oracle_sql()
    assert set(sql) <= set(queries) and len(queries) > 100
