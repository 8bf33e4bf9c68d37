"""Sources, sinks and streams."""

import pytest
from pyspark.sql import functions as F

from ordermine.operators import greedy, strict
from ordermine.plans import workloads
from ordermine.sources import files, matrices
from ordermine.sources.matrices import ATTRS, EVENT_TYPES, matrix, normalise
from ordermine.storage import clear, load, save, shared_folder
from ordermine.streaming import matrices as streams


@pytest.fixture()
def slices(spark, data, tmp_path):
    """Events in three files by time."""
    events = load(spark, data, "events").select("event_id", "ts", "user_id", "event_type", F.col("value").cast("double").alias("value"), "props")
    for k in range(3):
        events.where(f"event_id >= {k * 334} and event_id < {(k + 1) * 334}").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    return events, str(tmp_path / "in"), str(tmp_path)


def same(a, b):
    return sorted(map(repr, a.collect())) == sorted(map(repr, b.collect()))


def test_round_trips(spark, data, tmp_path):
    m = matrix(spark, data, "emb8")
    files.write_matrix_csv(m, str(tmp_path / "m"), list(ATTRS["emb8"]))
    back = files.read_matrix_csv(spark, str(tmp_path / "m"), list(ATTRS["emb8"]))
    assert same(m.orderBy("object_id"), back.orderBy("object_id"))
    e = load(spark, data, "events").select("event_id", "event_type")
    e.write.json(str(tmp_path / "j"))
    e.write.orc(str(tmp_path / "o"))
    load(spark, data, "region").select("r_name").write.text(str(tmp_path / "t"))
    assert same(files.read_json(spark, str(tmp_path / "j"), "event_id bigint, event_type string"), e)
    assert same(files.read_orc(spark, str(tmp_path / "o")), e)
    assert files.read_text(spark, str(tmp_path / "t")).count() == 5
    with pytest.raises(ValueError):
        files.read_checked(spark, f"{data}/region.parquet", "r_regionkey string")
    assert files.read_checked(spark, f"{data}/region.parquet", "r_regionkey int").count() == 5
    with pytest.raises(ValueError):
        load(spark, data, "nothing")


def test_saved_results(spark, data, tmp_path):
    r = workloads.merged(spark, data, "supp_year", 2)
    files.save_result(r, str(tmp_path / "r"))
    back = files.load_result(spark, str(tmp_path / "r"))
    assert same(r.clusters, back.clusters) and same(r.members, back.members)
    one = files.load_result(spark, str(tmp_path / "r"), 2)
    assert one.lineage.where("level <> 2").count() == 0
    assert "PartitionFilters: [isnotnull(level" in one.lineage._jdf.queryExecution().executedPlan().toString()
    files.export(r, str(tmp_path / "x"), list(ATTRS["supp_year"]))
    assert spark.read.json(str(tmp_path / "x")).where("ord like '%>%'").count() == r.clusters.count()
    assert greedy.run.__doc__


def test_shared_folder_and_clear(spark):
    kept = save(spark.range(3))
    assert kept.count() == 3
    assert all(f.startswith(("file:", "/")) and shared_folder(spark).split(":")[-1].lstrip("/") in f for f in kept.inputFiles())
    assert callable(clear)


def test_views(spark, data):
    assert "lineitem" in files.register(spark, data)
    assert spark.sql("select count(*) n from region").first().n == 5


def test_windows_equal_batch(spark, slices):
    events, path, tmp = slices
    flush = events.agg(F.max("ts")).first()[0]
    for name, make in (("tumbling", streams.tumbling), ("sliding", streams.sliding), ("session", streams.session)):
        got = streams.drain(make(streams.read(spark, path)), name, f"{tmp}/c_{name}")
        want = make(events)
        key = "start" if name != "session" else "end"
        closed = got.agg(F.max(key)).first()[0]
        assert closed is not None and got.exceptAll(want).count() == 0
        early = want.where(F.col(key) < F.lit(flush) - F.expr("interval 3 days"))
        assert early.exceptAll(got).count() == 0


def test_late_rows_are_dropped(spark, slices):
    events, path, tmp = slices
    first = events.agg(F.min("ts")).first()[0]
    out = streams.tumbling(streams.read(spark, path), "1 hour", "1 hour")
    query = out.writeStream.format("memory").queryName("late").outputMode("append").option("checkpointLocation", f"{tmp}/c_late").trigger(availableNow=True).start()
    query.awaitTermination()
    n = spark.table("late").agg(F.sum("n")).first()[0]
    late = events.limit(5).withColumn("event_id", F.col("event_id") + 10**6).withColumn("ts", F.lit(first))
    late.coalesce(1).write.mode("append").parquet(path)
    again = out.writeStream.format("noop").outputMode("append").option("checkpointLocation", f"{tmp}/c_late").trigger(availableNow=True).start()
    again.awaitTermination()
    dropped = sum(op["numRowsDroppedByWatermark"] for p in again.recentProgress for op in p["stateOperators"])
    assert n > 0 and dropped >= 1


def test_repeated_events_are_dropped(spark, slices):
    events, path, tmp = slices
    events.where("event_id >= 900").coalesce(1).write.mode("append").parquet(path)
    got = streams.drain(streams.dedup(streams.read(spark, path)), "dedup", f"{tmp}/c_dedup")
    assert got.count() == events.count() == got.select("event_id").distinct().count()


def test_state_equals_batch_average(spark, slices):
    events, path, tmp = slices
    rows = []
    out = streams.user_averages(streams.read(spark, path))
    query = out.writeStream.outputMode("update").option("checkpointLocation", f"{tmp}/c_avg").foreachBatch(lambda df, epoch: rows.extend((epoch, r.object_id, r.vals) for r in df.collect())).trigger(availableNow=True).start()
    query.awaitTermination()
    latest = {o: v for _, o, v in sorted(rows, key=lambda r: r[0])}
    batch = events.groupBy("user_id").pivot("event_type", list(EVENT_TYPES)).agg(F.avg("value")).collect()
    for r in batch:
        for k, kind in enumerate(EVENT_TYPES):
            a, b = latest[r.user_id][k], r[kind]
            assert (a is None and b is None) or abs(a - b) < 1e-9


def test_support_changes_add_up(spark, slices):
    events, path, tmp = slices
    orders = [[0, 1], [1, 0], [2, 3, 4]]
    total = {}

    def add(df, epoch):
        for r in df.collect():
            total[tuple(r.ord)] = total.get(tuple(r.ord), 0) + r.change

    query = streams.support_changes(streams.read(spark, path), orders).writeStream.outputMode("update").option("checkpointLocation", f"{tmp}/c_sup").foreachBatch(add).trigger(availableNow=True).start()
    query.awaitTermination()
    averages = matrix(spark, "/root/testdata/sf0.001", "user_type")
    given = spark.createDataFrame([(o,) for o in orders], "ord array<int>")
    want = {tuple(r.ord): r.n for r in streams.support(averages, given).collect()}
    assert {o: total.get(o, 0) for o in want} == want


def test_mining_again_each_epoch(spark, slices):
    events, path, tmp = slices
    found = {}
    query = streams.remine(streams.user_averages(streams.read(spark, path)), 3, 3, lambda c, epoch: found.update({epoch: {tuple(r.ord): r.n_objects for r in c.collect()}}), f"{tmp}/c_re", f"{tmp}/snap")
    query.awaitTermination()
    m = normalise(matrix(spark, "/root/testdata/sf0.001", "user_type"))
    want = {tuple(r.ord): r.n_objects for r in strict.mine(m, 3, 3).clusters.collect()}
    assert found[max(found)] == want and len(found) >= 2


def test_stream_joins(spark, slices):
    events, path, tmp = slices
    got = streams.drain(streams.errors_near_purchases(streams.read(spark, path), "30 minutes"), "near", f"{tmp}/c_near")
    want = streams.errors_near_purchases(events, "30 minutes")
    assert same(got, want) and got.count()
    kinds = spark.createDataFrame([("error", "bad"), ("purchase", "good")], "event_type string, category string")
    got = streams.drain(streams.with_category(streams.read(spark, path), kinds), "static", f"{tmp}/c_static")
    assert got.where("category = 'bad'").count() == events.where("event_type = 'error'").count()


def test_restart_gives_the_same(spark, slices):
    events, path, tmp = slices
    for k in range(2):
        query = streams.dedup(streams.read(spark, path)).writeStream.format("parquet").option("path", f"{tmp}/out").option("checkpointLocation", f"{tmp}/c_restart").trigger(availableNow=True).start()
        query.awaitTermination()
        assert spark.read.parquet(f"{tmp}/out").count() == events.count()


def test_equal_means_are_tied_whatever_the_order_they_are_added_in(spark):
    cells = [(1, 0, v) for v in (0.1, 0.2, 0.3)] + [(1, 1, v) for v in (0.3, 0.2, 0.1)] + [(1, 2, 0.2), (2, 0, float("nan")), (2, 0, 1.0), (2, 1, 5.0), (2, 2, None)]
    df = spark.createDataFrame(cells, "object_id bigint, a int, v double").coalesce(1)
    spec = matrices.MatrixSpec(F.col("object_id"), F.col("a").cast("string"), F.col("v"), ("0", "1", "2"), matrices.exact_mean)
    m = matrices.normalise(matrices.wide(matrices.long(df, spec), 3))
    assert {r.object_id: r.ranks for r in m.collect()} == {1: [0, 0, 0], 2: [None, 0, None]}
