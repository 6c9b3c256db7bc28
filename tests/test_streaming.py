from datetime import datetime, timedelta

from pyspark.sql import functions as F

from treeseek.sources.tables import SCHEMAS
from treeseek.streaming import events as E


def feed(spark, folder):
    start = datetime(2024, 1, 1)
    kinds = ["click", "view", "purchase", "error"]
    rows = [(i, start + timedelta(minutes=13 * i), i % 3, kinds[i % 4], float(i), "{}") for i in range(300)]
    for k in range(3):
        spark.createDataFrame(rows[100 * k : 100 * k + 100], SCHEMAS["events"]).coalesce(1).write.mode("append").parquet(folder)
    return spark.createDataFrame(rows, SCHEMAS["events"])


def run(spark, df, name, mode):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).start()
    q.processAllAvailable()
    q.stop()
    return spark.table(name)


def test_windows_equal_the_batch(spark, tmp_path):
    batch = feed(spark, str(tmp_path / "in"))
    got = run(spark, E.tumbling(E.source(spark, str(tmp_path / "in"), 10)), "tumbling", "complete")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, E.tumbling(batch).collect()))


def test_sessions_and_alerts(spark, tmp_path):
    batch = feed(spark, str(tmp_path / "in"))
    got = run(spark, E.alerts(E.source(spark, str(tmp_path / "in"), 10), ["click", "purchase"]), "alerts", "append")
    assert sorted(r.user_id for r in got.collect()) == [0, 1, 2]
    assert E.sessions(batch).agg(F.sum("n")).first()[0] == 300


def test_index_is_appended_once(spark, tmp_path):
    feed(spark, str(tmp_path / "in"))
    for _ in range(2):
        E.append_index(E.source(spark, str(tmp_path / "in")), str(tmp_path / "out"), str(tmp_path / "cp")).awaitTermination()
    assert spark.read.parquet(str(tmp_path / "out")).count() == 600


def test_interval_join(spark, tmp_path):
    batch = feed(spark, str(tmp_path / "in"))
    want = E.purchases_after_clicks(batch).select("click_id", "purchase_id").collect()
    got = run(spark, E.purchases_after_clicks(E.source(spark, str(tmp_path / "in"), 10)), "pairs", "append").select("click_id", "purchase_id")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want))
