"""As-of joins, files, user functions and the stream, against plain versions."""

import random
from datetime import datetime, timedelta

import pytest
from pyspark.sql import functions as F

from meshground.functions import udfs
from meshground.functions.asof import as_of
from meshground.operators.mesh import element_sides
from meshground.sources import files
from meshground.sources import tables as T
from meshground.streaming.steps import StreamRun, detect_steps, detect_stream


def test_as_of(spark):
    r = random.Random(4)
    start = datetime(2024, 1, 1)
    when = lambda: start + timedelta(hours=r.randint(0, 200))
    left = [(i, r.choice([1, 1, 1, 2, None]), when() if r.random() < 0.95 else None) for i in range(120)]
    right = [(1000 + i, r.choice([1, 1, 1, 2, None]), when() if r.random() < 0.95 else None, r.random()) for i in range(40)]
    a = spark.createDataFrame(left, "id long, k long, ts timestamp_ntz")
    b = spark.createDataFrame(right, "rid long, k long, ts timestamp_ntz, v double")
    got = {x.id: (x.rid_as_of, x.v_as_of) for x in as_of(a, b, "k", "ts", "rid", ["rid", "v"]).collect()}
    for i, k, t in left:
        fits = [(ts, rid, v) for rid, rk, ts, v in right if None not in (k, t, ts) and rk == k and ts <= t]
        assert got[i] == (max(fits)[1:] if fits else (None, None))
    assert as_of(a.limit(0), b, "k", "ts", "rid", ["v"]).isEmpty()


def test_files(spark, tmp_path):
    df = spark.createDataFrame([(1, 'a "q", b', None), (2, None, 2.5), (3, "two\nlines", -1.0)], "u long, t string, x double")
    for fmt in files.FORMATS:
        files.write_table(df, f"{tmp_path}/{fmt}", fmt)
        assert sorted(files.read_table(spark, f"{tmp_path}/{fmt}", df.schema, fmt).collect()) == sorted(df.collect()), fmt
        with pytest.raises(Exception):  # noqa: B017
            files.write_table(df, f"{tmp_path}/{fmt}", fmt)
    with pytest.raises(ValueError):
        files.read_table(spark, f"{tmp_path}/csv", df.schema, "xml")
    (tmp_path / "edges.txt").write_text("# u v\n1 2\n\n 3,4\n5\t6 9\nx y\n7\n")
    assert sorted(tuple(r) for r in files.read_edge_list(spark, f"{tmp_path}/edges.txt").collect()) == [(1, 2), (3, 4), (5, 6)]


def test_user_functions(spark):
    cells = spark.createDataFrame([(0, 0, True), (1, 0, False), (2, 2, False)], "x long, y long, g boolean")
    m = T.mesh_of(cells, T.WIDE)
    udfs.register(spark, m)
    rows = spark.sql("SELECT eid, ring_area(ring) AS area FROM mesh_elements").collect()
    assert len(rows) == 3 and {r.area for r in rows} == {2}
    same = m.elements.select(udfs.ring_area_expression("ring", T.WIDE).alias("a"), udfs.ring_area_expression(F.reverse("ring"), T.WIDE).alias("b")).collect()
    assert {(r.a, r.b) for r in same} == {(2, -2)}
    got = spark.sql("SELECT eid, s.u, s.v FROM mesh_elements, LATERAL ring_sides(ring) AS s")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, element_sides(m.elements).collect()))
    two = spark.createDataFrame([(1, 5), (1, 3), (1, 3), (1, 9), (2, None)], "k long, i long").groupBy("k").agg(udfs.two_least(spark)(F.col("i")).alias("t"))
    assert {r.k: r.t for r in two.collect()} == {1: "3,5", 2: ""}


def test_stream_gives_closed_windows_once(spark, tmp_path):
    r = random.Random(9)
    start = datetime(2024, 1, 1)

    def rows(day0, day1, n):
        return [(i, r.randint(0, 30), start + timedelta(days=r.uniform(day0, day1)), r.choice(["signup", "view"]), r.uniform(50, 150), f'{{"k": {r.randint(0, 12)}}}') for i in range(n)]

    schema = "event_id long, user_id long, ts timestamp_ntz, event_type string, value double, props string"
    parts = [rows(0, 7, 200), rows(7, 21, 300), rows(28, 30, 60), rows(1, 2, 5)]  # the last are late
    for i, part in enumerate(parts):
        spark.createDataFrame(part, schema).coalesce(1).write.parquet(f"{tmp_path}/events-{i}")
    import pathlib
    import shutil

    for i in range(len(parts)):
        f = next(pathlib.Path(tmp_path, f"events-{i}").glob("part-*.parquet"))
        shutil.move(f, tmp_path / f"stream{i}.parquet")
        import os

        os.utime(tmp_path / f"stream{i}.parquet", (1e9 + i, 1e9 + i))
    run, seen = StreamRun(), []
    got = {x.start.day: (x.cells, x.removed) for x in detect_stream(spark, f"{tmp_path}/stream", each=lambda v, n: seen.append(v.count()), late="1 days", run=run).collect()}
    on_time = spark.createDataFrame([x for p in parts[:3] for x in p], schema)
    on_time.write.parquet(f"{tmp_path}/all/events.parquet")
    cells = T.pulse(spark, f"{tmp_path}/all")
    n = {x.step: x.n for x in cells.select("step", "x", "y").distinct().groupBy("step").agg(F.count(F.lit(1)).alias("n")).collect()}
    gone = {x.step: x.n for x in detect_steps(cells).groupBy("step").agg(F.count_if(~F.col("keep")).alias("n")).collect()}
    assert got == {1 + 7 * k: (n[k], gone[k]) for k in (0, 1, 2)}  # week 4 is still open
    assert run.late_rows > 0 and run.batches == len(seen) >= 1
