"""Streamed catalogs equal the batch's."""

from superlevel.streaming.snapshots import catalog, sessions, stream_catalogs

SF = "/root/testdata/sf0.001"


def test_stream_equals_batch(spark, tmp_path):
    path = f"{SF}/events.parquet"
    schema = spark.read.parquet(path).schema
    src = tmp_path / "src"
    spark.read.parquet(path).write.parquet(str(src))
    stream = spark.readStream.schema(schema).parquet(str(src))
    stream_catalogs(stream, str(tmp_path / "out"), str(tmp_path / "check"), 1, 1).awaitTermination()
    got = spark.read.parquet(str(tmp_path / "out"))
    batch = catalog(spark.read.parquet(path), 1, 1)
    names = ["snapshot", "halo", "n", "total", "peak"]
    closed = got.agg({"snapshot": "max"}).first()[0]  # the last day stays open until the watermark passes it
    a = sorted(map(str, got.select([got[n].cast("double").alias(n) for n in names]).collect()))
    b = sorted(map(str, batch.where(batch.snapshot <= closed).select([batch[n].cast("double").alias(n) for n in names]).collect()))
    assert a == b and len(a) > 0


def test_sessions_plan(spark):
    path = f"{SF}/events.parquet"
    assert sessions(spark.read.parquet(path)).count() > 0
