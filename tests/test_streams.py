import datetime as dt

from pyspark.sql import functions as F

from sketchnn.functions.vectors import l2
from sketchnn.operators.exact import exact_knn
from sketchnn.plans.planner import plan
from sketchnn.plans.index import build_index
from sketchnn.plans.projection import gaussian_directions, project
from sketchnn.streaming import profiles, serving

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double"


def day(n, hour=0, minute=0):
    return dt.datetime(2024, 1, n, hour, minute)


def test_batch_and_stream_profiles_agree(spark):
    events = spark.read.parquet("/root/testdata/sf0.001/events.parquet")
    for kind in ("tumbling", "sliding", "session"):
        a = profiles.profiles(events, kind).withColumn("total", F.round("total", 4))
        b = profiles.stream_profiles(spark, "/root/testdata/sf0.001", kind).withColumn("total", F.round("total", 4))
        assert a.exceptAll(b).count() == b.exceptAll(a).count() == 0 and a.count() > 0


def test_late_rows(spark, tmp_path):
    """A row older than the watermark is dropped; one within it still counts."""
    source = str(tmp_path / "events")
    files = [[(1, day(1, 10), 7, "a", 1.0), (2, day(3, 0), 7, "a", 1.0)], [(3, day(3, 0, 30), 7, "a", 1.0)], [(4, day(1, 11), 7, "a", 1.0), (5, day(2, 23, 30), 7, "a", 1.0), (6, day(6), 7, "a", 1.0)], [(7, day(9), 7, "a", 1.0)], [(8, day(12), 7, "a", 1.0)]]
    for i, rows in enumerate(files):
        spark.createDataFrame(rows, EVENTS).coalesce(1).write.mode("append").parquet(source)
        for f in (tmp_path / "events").glob("part-*"):
            f.rename(f.with_name(f"{i}-" + f.name)) if not f.name[0].isdigit() else None
    stream = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).parquet(source)
    got = {(r.start.day, r.n) for r in profiles.drain(profiles.profiles(stream, "tumbling"), "append").collect()}
    # The first day was closed when row 4 came; row 5 was within an hour of the latest event.
    assert (1, 1) in got and (2, 1) in got and (3, 2) in got


def vectors(spark, n=120):
    return spark.range(n).select("id", F.transform(F.sequence(F.lit(0), F.lit(5)), lambda i: F.rand(7) * 0 + F.sin(F.col("id") * (i + 1) * 1.7)).alias("vec"))


def test_standing_queries_equal_batch(spark, tmp_path):
    points = vectors(spark)
    queries = points.filter("id % 40 = 3").select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))
    points.repartition(5, "id").write.parquet(str(tmp_path / "p"))
    stream = spark.readStream.schema(points.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "p"))
    got = serving.run_standing_queries(spark, stream, queries, 4)
    want = exact_knn(points, queries, 4)
    assert sorted((r.qid, r["rank"], r.id) for r in got.collect()) == sorted((r.qid, r["rank"], r.id) for r in want.collect())


def test_ingest(spark, tmp_path):
    points = vectors(spark)
    points.repartition(3, "id").write.parquet(str(tmp_path / "p"))
    turn = gaussian_directions(6, 4, 1)
    stream = spark.readStream.schema(points.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "p"))
    serving.ingest(stream, turn, str(tmp_path / "out"), str(tmp_path / "marks")).awaitTermination()
    got = spark.read.parquet(str(tmp_path / "out/sketch")).select("id", *[F.round(f"s{j}", 9) for j in range(4)])
    want = project(points, turn).select("id", *[F.round(f"s{j}", 9) for j in range(4)])
    assert got.exceptAll(want).count() == want.exceptAll(got).count() == 0


def test_served_queries(spark, tmp_path):
    points = vectors(spark)
    index = build_index(points, plan(120, 1.5, m=6), 6, rows_per_block=16)
    queries = points.filter("id % 30 = 1").select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))
    queries.repartition(2, "qid").write.parquet(str(tmp_path / "q"))
    stream = spark.readStream.schema(queries.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "q"))
    from sketchnn.operators.search import dual_stop

    got = serving.serve(index, stream, 2)
    want = dual_stop(index, queries, 2)
    key = lambda df: sorted((r.qid, r["rank"], r.id, r.stop_reason) for r in df.collect())
    assert key(got) == key(want) and l2 is not None
