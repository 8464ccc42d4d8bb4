from itemsmith.streaming import streams


def test_many_types_of_one_user_over_files(spark, tmp_path):
    """A type that is rare in the first file and common in all keeps its first count."""
    first = [f"a{i:02d}" for i in range(12)] * 2 + ["z"]
    for k, types in enumerate([first, ["z"] * 2]):
        rows = [(i, 1, t) for i, t in enumerate(types)]
        made = spark.createDataFrame(rows, "event_id bigint, user_id bigint, event_type string")
        made.selectExpr("event_id", "timestamp'2024-01-01 00:00:00' as ts", "user_id", "event_type", "1.0D as value", "'' as props").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    query = streams.heavy_users(streams.event_stream(spark, str(tmp_path / "in")), k=1).writeStream.format("memory").queryName("heavy_all").outputMode("update")
    query.option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start().awaitTermination()
    assert (1, "z", 3) in {tuple(r) for r in spark.table("heavy_all").collect()}
