"""Streams give what batches give; late and repeated rows are dropped; a restart goes on where it was."""

import pytest
from pyspark.sql import functions as F

from probagg.model import UncertainStream
from probagg.operators import occ_sketch, relational, suffix_sampler
from probagg.sources import workloads as W
from probagg.streaming import reservoir, sketches

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def files(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("events"))
    rows = spark.read.parquet(f"{SF}/events.parquet")
    n = rows.count()
    for i in range(3):
        rows.filter((F.col("event_id") * 3 / n).cast("int") == i).coalesce(1).write.mode("append").parquet(path)
    return path


def cells(df, *keys):
    return {tuple(r[k] for k in (*keys, "copy", "level")): (round(r.ls, 8), r.sure) for r in df.collect()}


def test_whole_stream_sketch_equals_batch(spark, files):
    us = sketches.read_events(spark, files)
    got = sketches.drain(sketches.occ_cells(us, 8), "whole", "complete")
    batch = occ_sketch.occ_build(W.load(spark, SF, "W4"), 8)
    assert cells(got) == cells(batch.cells)
    assert sketches.as_sketch(got, 8).estimate().first() == pytest.approx(batch.estimate().first())


def test_windows_equal_batch_and_survive_a_restart(spark, files, tmp_path):
    us = sketches.read_events(spark, files)
    sketches.write_batches(sketches.occ_windows(us, "1 day", 4), f"{tmp_path}/out", f"{tmp_path}/check").awaitTermination()
    sketches.write_batches(sketches.occ_windows(us, "1 day", 4), f"{tmp_path}/out", f"{tmp_path}/check").awaitTermination()
    got = cells(spark.read.parquet(f"{tmp_path}/out"), "window_start")
    rows = W.events(spark.read.parquet(f"{SF}/events.parquet"), True, True).df
    days = sorted({k[0] for k in got})
    assert len(days) > 5
    for day in days[:2]:
        part = UncertainStream(rows.filter(F.date_trunc("day", "ts") == F.lit(day)))
        assert {k[1:]: v for k, v in got.items() if k[0] == day} == cells(occ_sketch.occ_build(part, 4).cells)


def test_repeated_rows_are_dropped(spark, tmp_path):
    rows = spark.read.parquet(f"{SF}/events.parquet")
    for _ in range(2):
        rows.coalesce(1).write.mode("append").parquet(f"{tmp_path}/twice")
    us = sketches.unique_rows(sketches.read_events(spark, f"{tmp_path}/twice", files=2), "60 days")
    got = sketches.drain(us.df.select("row_id"), "unique", "append")
    assert got.count() == W.load(spark, SF, "W4").df.count()


def test_tumbling_drops_late_rows(spark, tmp_path):
    make = lambda rows: spark.createDataFrame(rows, "event_id long, m int, user_id long, event_type string, value double, props string").selectExpr("event_id", "cast(timestamp_seconds(1700000000 + m * 60) as timestamp_ntz) ts", "user_id", "event_type", "value", "props")
    row = lambda i, m: (i, m, 1, "view", 250.0, "{}")
    for i, part in enumerate(([row(1, 0), row(2, 5)], [row(3, 200)], [row(5, 400)], [row(4, 1)], [row(6, 800)], [row(7, 2000)])):
        make(part).coalesce(1).write.parquet(f"{tmp_path}/part{i}")
    us = sketches.read_events(spark, f"{tmp_path}/part*")
    got = sketches.drain(sketches.tumbling(us, "1 hour"), "late", "append")
    assert sum(r.n for r in got.collect()) == 5 and not [r for r in got.collect() if r["n"] == 3]


def test_sessions_and_joins_run(spark, files):
    us = sketches.read_events(spark, files)
    got = sketches.drain(sketches.sessions(us, "1 day"), "sess", "append")
    rows = W.events(spark.read.parquet(f"{SF}/events.parquet"), True, True).df
    assert 0 < got.count() <= relational.sessions(rows, "item", "1 day").count()
    both = sketches.interval_join(sketches.read_events(spark, files), sketches.read_events(spark, files), "1 HOURS")
    assert sketches.drain(both, "joined", "append").count() >= rows.count()


def test_reservoir_state(spark, files):
    us = sketches.read_events(spark, files)
    got = {r.copy: r for r in sketches.drain(reservoir.suffix_stream(us, 3, 4), "res", "update").orderBy("total").collect()}
    batch = W.load(spark, SF, "W4", True).df.toPandas().sort_values("row_id")
    for c in range(4):
        state = reservoir.step((0.0, None, 0.0, None, 0.0), batch["item"].to_numpy(), batch["p"].to_numpy(), batch["row_id"].to_numpy(), c, 1)
        assert got[c].total == pytest.approx(state[0]) and got[c].row_id == state[3]
        assert got[c].x == pytest.approx(((state[2] + state[4]) ** 3 - state[4] ** 3) * state[0] / state[2])


def test_reservoir_by_micro_batches(spark, files):
    """Three micro-batches, one of them replayed, give the samples and later weights of all rows at once."""
    us = W.load(spark, SF, "W4", True)
    cuts = [0, 300, 301, 10**9]
    kept = reservoir.SuffixReservoir(spark, 20, family="portable")
    for i in (0, 1, 1, 2):
        kept.update(us.df.filter((us.df.row_id >= cuts[i]) & (us.df.row_id < cuts[i + 1])).repartition(3), i)
    want = {r.copy: r.x for r in suffix_sampler.copy_estimates(us, 3, 20, family="portable").collect()}
    assert {r.copy: r.x for r in kept.estimates(3).collect()} == pytest.approx(want)
    query = sketches.read_events(spark, files).df
    live = reservoir.SuffixReservoir(spark, 20, family="portable")
    query.writeStream.foreachBatch(live.update).trigger(availableNow=True).start().awaitTermination()
    assert {r.copy: r.x for r in live.estimates(3).collect()} == pytest.approx(want)
