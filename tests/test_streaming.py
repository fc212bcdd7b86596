from pyspark.sql import functions as F

from docrel.mapping.plans import PLANNERS
from docrel.streaming import streams
from docrel.workloads import families as fam


def collect(df, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def source(spark, sf, table, tmp, parts=4):
    df = spark.read.parquet(f"{sf}/{table}.parquet")
    df.repartition(parts).write.parquet(str(tmp))
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 2).parquet(str(tmp)), df


def same(a, b):
    for c, t in a.dtypes:
        if t == "timestamp":
            a = a.withColumn(c, F.col(c).cast("timestamp_ntz"))
    for c, t in b.dtypes:
        if t == "timestamp":
            b = b.withColumn(c, F.col(c).cast("timestamp_ntz"))
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_windows_equal_batch(spark, sf, tmp_path):
    s, b = source(spark, sf, "events", tmp_path / "e")
    far = "10000 days"
    assert same(collect(streams.windowed(s, late=far), "tumble", "complete"), streams.windowed(b))
    s2 = spark.readStream.schema(b.schema).parquet(str(tmp_path / "e"))
    assert same(collect(streams.windowed(s2, "1 hour", "15 minutes", late=far), "slide", "complete"), streams.windowed(b, "1 hour", "15 minutes"))


def test_sessions_equal_batch(spark, sf, tmp_path):
    s, b = source(spark, sf, "events", tmp_path / "e", 1)
    got = collect(streams.sessions(s, late="10000 days"), "sess", "complete")
    assert same(got, streams.sessions(b))


def test_ingest_equals_batch_load(spark, sf, tmp_path):
    docs = fam.thread_docs(spark, sf).select("doc_id", "xml")
    docs.repartition(3).write.parquet(str(tmp_path / "d"))
    m = PLANNERS["hybrid"](fam.simple_dtd("thread"))
    s = spark.readStream.schema(docs.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "d"))
    streams.ingest(s, m, str(tmp_path / "out"), str(tmp_path / "ck")).awaitTermination()
    for r in m.relations:
        assert same(streams.ingested(spark, m, str(tmp_path / "out"), r), fam.store(spark, sf, "thread", "hybrid").frame(r))


def test_rejects_of_a_stream_are_kept(spark, tmp_path):
    bad = [(1, "<conversation><message>"), (2, "<conversation></conversation>"), (3, "<conversation><message><role>u</role><text>x</text></message></conversation>")]
    docs = spark.createDataFrame(bad, "doc_id long, xml string")
    docs.write.parquet(str(tmp_path / "d"))
    m = PLANNERS["hybrid"](fam.simple_dtd("thread"))
    streams.ingest(spark.readStream.schema(docs.schema).parquet(str(tmp_path / "d")), m, str(tmp_path / "out"), str(tmp_path / "ck")).awaitTermination()
    assert {r["doc_id"]: r["error"].split()[-1] for r in streams.rejects(spark, str(tmp_path / "out")).collect() if r["doc_id"] == 2} == {2: "message"}
    assert {r["doc_id"] for r in streams.rejects(spark, str(tmp_path / "out")).collect()} == {1, 2}
    assert [r["doc_id"] for r in streams.ingested(spark, m, str(tmp_path / "out"), "conversation").collect()] == [3]


def test_incomplete_conversations_time_out(spark, tmp_path):
    import time

    schema = "conv_id long, turn long, role string, text string, n_turns long"
    spark.createDataFrame([(1, 0, "user", "a", 2), (2, 0, "user", "b", 1)], schema).write.mode("append").parquet(str(tmp_path / "t"))
    s = spark.readStream.schema(schema).parquet(str(tmp_path / "t"))
    q = streams.assemble(s, wait_s=1).writeStream.format("memory").queryName("waited").outputMode("append").trigger(processingTime="500 milliseconds").start()
    try:
        end = time.time() + 60
        while time.time() < end and not (q.lastProgress and q.lastProgress["stateOperators"] and q.lastProgress["stateOperators"][0]["numRowsTotal"] == 0 and spark.table("waited").count()):
            time.sleep(0.5)
        spark.createDataFrame([(1, 1, "user", "c", 2), (3, 0, "user", "d", 1)], schema).write.mode("append").parquet(str(tmp_path / "t"))
        while time.time() < end and spark.table("waited").count() < 2:
            time.sleep(0.5)
        assert sorted(r["conv_id"] for r in spark.table("waited").collect()) == [2, 3]
    finally:
        q.stop()


def test_duplicates_and_joins(spark, sf, tmp_path):
    s, b = source(spark, sf, "events", tmp_path / "e")
    twice = s.unionByName(spark.readStream.schema(b.schema).parquet(str(tmp_path / "e")))
    assert collect(streams.deduplicated(twice, "event_id", "10000 days"), "dedup").count() == b.count()
    c = spark.read.parquet(f"{sf}/customer.parquet")
    s2 = spark.readStream.schema(b.schema).parquet(str(tmp_path / "e"))
    assert collect(streams.enriched(s2, c), "enrich").count() == b.count()
    s3 = spark.readStream.schema(b.schema).parquet(str(tmp_path / "e"))
    s4 = spark.readStream.schema(b.schema).parquet(str(tmp_path / "e"))
    got = collect(streams.follow_ups(s3.where("event_type = 'view'"), s4.where("event_type = 'purchase'"), late="10000 days"), "follow")
    v, p = b.where("event_type = 'view'").alias("v"), b.where("event_type = 'purchase'").alias("p")
    want = p.join(v, F.expr("p.user_id = v.user_id AND p.ts >= v.ts AND p.ts <= v.ts + INTERVAL 1 hour")).select(F.col("p.event_id").alias("event_id"), F.col("v.event_id").alias("view_id"))
    assert same(got, want)


def test_late_rows_are_dropped(spark, tmp_path):
    rows = spark.createDataFrame([(1, "2024-01-01 10:00:00", "a", 1.0)], "event_id long, ts string, event_type string, value double").withColumn("ts", F.to_timestamp("ts"))
    rows.write.mode("append").parquet(str(tmp_path / "l"))
    s = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "l"))
    w = streams.windowed(s)
    run = lambda: w.writeStream.format("parquet").option("path", str(tmp_path / "o")).option("checkpointLocation", str(tmp_path / "c")).outputMode("append").trigger(availableNow=True).start().awaitTermination()
    run()
    for n, ts in ((2, "2024-01-02 10:00:00"), (3, "2024-01-01 10:10:00"), (4, "2024-01-03 10:00:00")):
        rows.select(F.lit(n).cast("long").alias("event_id"), F.to_timestamp(F.lit(ts)).alias("ts"), "event_type", "value").write.mode("append").parquet(str(tmp_path / "l"))
        run()
    got = {str(r["start"]): r["n"] for r in spark.read.parquet(str(tmp_path / "o")).collect()}
    assert got["2024-01-01 10:00:00"] == 1


def test_conversations_are_assembled(spark, sf, tmp_path):
    b = spark.read.parquet(f"{sf}/conversations.parquet")
    n = b.groupBy("conv_id").agg(F.count("*").alias("n_turns"))
    b = b.join(n, "conv_id")
    b.repartition(5).write.parquet(str(tmp_path / "t"))
    s = spark.readStream.schema(b.schema).option("maxFilesPerTrigger", 2).parquet(str(tmp_path / "t"))
    got = collect(streams.assemble(s), "assembled", "append")
    assert same(got.select(F.col("conv_id").alias("doc_id"), "xml"), fam.thread_docs(spark, sf).select("doc_id", "xml"))


def test_late_split_counts(spark, sf):
    b = spark.read.parquet(f"{sf}/events.parquet")
    assert streams.late_split(b, 120).agg(F.sum("n")).first()[0] == b.count()


def test_state_of_conversations(spark, sf, tmp_path):
    b = spark.read.parquet(f"{sf}/conversations.parquet")
    b.repartition(4).write.parquet(str(tmp_path / "t"))
    s = spark.readStream.schema(b.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "t"))
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        out = s.groupBy("conv_id").transformWithStateInPandas(streams.LatestTurn(), "conv_id long, last_turn long", "Append", "None")
        got = collect(out, "latest").groupBy("conv_id").agg(F.max("last_turn").alias("t"))
    finally:
        spark.conf.unset("spark.sql.streaming.stateStore.providerClass")
    assert same(got, b.groupBy("conv_id").agg(F.max("turn").alias("t")))
