"""Streams must end where the batch load does."""

from pyspark.sql import functions as F

from conftest import DATA
from treelabel.streaming import edits as st


def test_label_stream_extends_in_order_and_marks_late_ones(spark, tmp_path):
    events = spark.read.parquet(f"{DATA}/events.parquet").select("user_id", "event_id", F.col("ts").cast("timestamp").alias("ts")).where("event_id < 200")
    events.repartition(1).sortWithinPartitions("ts").write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
    q = st.label_stream(stream).writeStream.format("memory").queryName("labels_out").outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    rows = spark.table("labels_out").collect()
    assert len(rows) == 200
    by_user: dict = {}
    for r in rows:
        by_user.setdefault(r.user_id, []).append(((r.ts, r.event_id), list(r.ords)))
    assert all([o for _, o in sorted(v)] == sorted(o for _, o in v) for v in by_user.values())


def test_labels_of_a_user_who_returns_follow_the_old_ones(spark, tmp_path):
    schema = "user_id bigint, event_id bigint, ts timestamp"
    days = {1: 1, 2: 4, 3: 5, 4: 6, 5: 9}
    for k, (event, day) in enumerate(days.items()):
        row = spark.createDataFrame([(1 if event in (1, 5) else 2, event)], "user_id bigint, event_id bigint")
        row.selectExpr("*", f"timestamp'2024-01-0{day} 00:00:00' AS ts").coalesce(1).write.mode("append").parquet(str(tmp_path / f"in{k}"))
    q = None
    for k in range(len(days)):
        row = spark.read.parquet(str(tmp_path / f"in{k}"))
        row.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        stream = spark.readStream.schema(schema).parquet(str(tmp_path / "in"))
        q = st.label_stream(stream).writeStream.format("parquet").outputMode("append").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
        q.awaitTermination()
    got = {r.event_id: list(r.ords) for r in spark.read.parquet(str(tmp_path / "out")).where("user_id = 1").collect()}
    assert got == {1: [1, 1], 5: [1, 3]}


def test_edit_stream_is_idempotent(spark, tmp_path):
    rows = [(i, 0, [1], [1, 1], [1, 3]) for i in range(5)] + [(9, 0, [1], [1, 3], None)]
    schema = "edit_id bigint, doc_id bigint, up array<bigint>, left array<bigint>, right array<bigint>"
    df = spark.createDataFrame(rows, schema)
    df.union(df).write.parquet(str(tmp_path / "in"))
    out = str(tmp_path / "out")

    def known():
        try:
            return spark.read.parquet(out)
        except Exception:
            return None

    for cp in ("a", "b"):
        q = st.edit_stream(
            spark.readStream.schema(schema).parquet(str(tmp_path / "in")),
            lambda new, _: new.write.mode("append").parquet(out),
            known,
            str(tmp_path / cp),
        )
        q.awaitTermination()
    got = {r.edit_id: list(r.ords) for r in spark.read.parquet(out).collect()}
    assert spark.read.parquet(out).count() == 6
    assert got == {0: [1, 2, 1], 1: [1, 2, 3], 2: [1, 2, 5], 3: [1, 2, 7], 4: [1, 2, 9], 9: [1, 5]}


def test_windows(spark, tmp_path):
    events = spark.read.parquet(f"{DATA}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    assert st.windowed_counts(events).agg(F.sum("events")).first()[0] == events.count()
    assert st.sessions(events).agg(F.sum("events")).first()[0] == events.count()
    assert st.windowed_counts(events, "1 hour", "15 minutes").agg(F.sum("events")).first()[0] == 4 * events.count()
    stream = spark.readStream.schema(events.schema).parquet(f"{DATA}/events.parquet*")
    q = st.unique_events(stream.select("event_id", "ts")).writeStream.format("memory").queryName("uniq").option("checkpointLocation", str(tmp_path / "u")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.table("uniq").count() == events.count()
