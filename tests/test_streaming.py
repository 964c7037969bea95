"""The stream's additive supports equal the batch's over closed windows."""

from basketlab import streaming


def test_stream_equals_batch(spark, data, tmp_path):
    events = spark.read.parquet(f"{data}/events.parquet")
    source = str(tmp_path / "in")
    late = spark.sql("SELECT -1L AS event_id, TIMESTAMP_NTZ '2030-01-01 00:00:00' AS ts, -1L AS user_id, 'end' AS event_type, 0.0D AS value, '' AS props")
    events.orderBy("ts").coalesce(1).write.option("maxRecordsPerFile", 300).parquet(source)
    late.select(*[late[c].cast(t) for c, t in events.dtypes]).write.mode("append").parquet(source)
    stream = streaming.read_stream(spark, source, events.schema, files_a_batch=10)
    q = streaming.append_supports(stream, str(tmp_path / "out"), str(tmp_path / "check"), kind="tumbling")
    q.awaitTermination()
    got = {r.itemset: r.support for r in streaming.total_supports(spark, str(tmp_path / "out")).collect()}
    want = {r.itemset: r.support for r in streaming.set_supports(streaming.baskets(events, "tumbling")).collect()}
    assert got == want
