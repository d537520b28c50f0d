import json

from pyspark.sql import functions as F

from cohortfrag.operators import clustering, taxonomy
from cohortfrag.streaming import counts_by_fragment, fragment_stream, ingest, late_rows, replay_windows
from cohortfrag.streaming.ingest import ClusterState

FOLDER = "/root/testdata/sf0.001"


def coded(spark):
    return taxonomy.event_codes(spark, FOLDER).where("tree_number is not null").select("event_id", F.col("ts").cast("timestamp").alias("ts"), F.col("tree_number").alias("term"), "tree_number")


def test_ingest_new_terms_and_restart(spark, tmp_path):
    rows = coded(spark)
    old = rows.where("event_id % 3 = 0").select("term", "tree_number").distinct()
    first = clustering.farthest_first(old, 0.15)
    state = ClusterState(first, old, 0.15, str(tmp_path / "state"))
    source, out = str(tmp_path / "in"), str(tmp_path / "out")
    rows.repartition(3).write.parquet(source)
    stream = lambda: spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(source)
    ingest(stream(), state, out, str(tmp_path / "check")).awaitTermination()
    back = spark.read.parquet(out)
    assert back.count() == rows.count() and back.where("fragment_id < 0").count() == 0
    bad = {r.check: r.violations for r in clustering.audit(state.assignment, rows.select("term", "tree_number").distinct(), 0.15).collect()}
    assert bad["not_covered"] == bad["assigned_twice"] == bad["too_far"] == 0
    ingest(stream(), state, out, str(tmp_path / "check")).awaitTermination()  # nothing new: nothing written again
    assert spark.read.parquet(out).count() == rows.count()
    assert back.groupBy("term").agg(F.count_distinct("fragment_id").alias("n")).where("n > 1").count() == 0
    # a driver that starts again takes the last state, and a batch that runs again gives its terms the same clusters
    again = ClusterState(first, old, 0.15, str(tmp_path / "state"))
    assert again.assignment.exceptAll(state.assignment).count() == 0 and again.assignment.count() == state.assignment.count() > first.count()
    want = {r.term: r.cluster_id for r in state.assignment.collect()}
    for batch in range(3):
        part = spark.read.parquet(out).where(F.col("batch") == batch)
        got = {r.term: r.cluster_id for r in again.absorb(part, batch).collect()}
        assert all(want[t] == c for t, c in got.items())


def test_windows_same_as_batch(spark, tmp_path):
    rows = coded(spark)
    assignment = clustering.farthest_first(rows.select("term", "tree_number").distinct(), 0.15)
    source = str(tmp_path / "in")
    rows.orderBy("ts").coalesce(1).write.parquet(source)
    stream = spark.readStream.schema(rows.schema).parquet(source)
    counts = counts_by_fragment(fragment_stream(stream, assignment), "ts", "6 hours", "1 day")
    q = counts.writeStream.format("memory").queryName("windows").outputMode("complete").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    want = replay_windows(fragment_stream(rows, assignment), "ts", "6 hours")
    got = spark.table("windows")
    assert got.exceptAll(want).count() == 0 and want.exceptAll(got).count() == 0
    assert json.loads(q.lastProgress.json)["numInputRows"] >= 0
    late = late_rows(rows, "ts", "2024-01-02 00:00:00", "6 hours")
    assert 0 < late.count() < rows.count()
