from pyspark.sql import functions as F

from polygram.operators import identify, profiles
from polygram.sources.io import DOCUMENTS, EVENTS
from polygram.streaming import streams


def test_identification_equals_batch(spark, small_dir, tmp_path):
    docs = spark.read.parquet(f"{small_dir}/documents.parquet")
    docs.repartition(3).write.parquet(str(tmp_path / "in"))
    refs = profiles.build_profile(docs, "lang", k=300)
    streams.identify_stream(streams.read_documents(spark, str(tmp_path / "in"), DOCUMENTS), refs, str(tmp_path / "out"), str(tmp_path / "cp")).awaitTermination()
    got = {(r.doc_id, r.label, r.dist) for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    assert got == {(r.doc_id, r.label, r.dist) for r in identify.identify(docs, refs).collect()}


def test_grown_profile_equals_batch(spark, small_dir, tmp_path):
    docs = spark.read.parquet(f"{small_dir}/documents.parquet")
    docs.repartition(2).write.parquet(str(tmp_path / "in"))
    streams.grow_profile(streams.read_documents(spark, str(tmp_path / "in"), DOCUMENTS), "lang", str(tmp_path / "out"), str(tmp_path / "cp")).awaitTermination()
    want = profiles.gram_counts(profiles.word_counts(docs, "lang", "text"))
    assert streams.read_grown(spark, str(tmp_path / "out")).exceptAll(want.select("key", "gram", "ord", "cnt")).count() == 0


def test_windows_and_code_state(spark, small_dir, tmp_path):
    events = spark.read.parquet(f"{small_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp")).orderBy("ts").limit(400)
    events.orderBy("ts").coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(EVENTS).parquet(str(tmp_path / "in"))
    q = streams.windowed(stream, "1 day", late="1 hour").writeStream.format("memory").queryName("w").outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination()
    got = {(r.start, r.event_type, r.n) for r in spark.table("w").collect()}
    assert got == {(r.start, r.event_type, r.n) for r in streams.windowed(events, "1 day").collect()}
    q = streams.stream_code_grams(stream).writeStream.format("memory").queryName("g").outputMode("update").trigger(availableNow=True).start()
    q.awaitTermination()
    from polygram.operators.codestream import code_grams

    want = {(r.doc_id, r.gram): r.c for r in code_grams(events, "user_id", ["ts", "event_id"], "event_type").collect()}
    assert {(r.user_id, r.gram): r.c for r in spark.table("g").groupBy("user_id", "gram").agg(F.sum("c").alias("c")).collect()} == want
