from meshground.plans import scaling as S
from meshground.sources import tables as T


def test_measures(spark):
    m = T.mesh_of(spark.createDataFrame([(0, 0, True), (1, 0, False), (2, 1, False)], "x long, y long, g boolean"))
    key = "spark.sql.shuffle.partitions"
    held = spark.conf.get(key)
    rows = S.strong_scaling(spark, m, [1, 2]).collect()
    assert [r["parts"] for r in rows] == [1, 2] and rows[0]["speedup"] == 1.0 and spark.conf.get(key) == held
    sent = S.send_counts(m).collect()
    assert sent and all(0 < r["busiest"] <= 2 and r["sends"] >= r["busiest"] and r["directed_edges"] == 22 for r in sent)
    step = {r["vid"]: r["x"] for r in S.solver_step(m).collect()}
    assert step[0] == 1.0 and step[2] == 0.5  # vertex 2 has two neighbours, one of them held
