"""Streams equal their batches where no row is late; plans prune, push down and stay free of Python."""

import shutil

from pyspark.sql import functions as F

from labelcode.operators import catalog, relational
from labelcode.sources import sinks
from labelcode.sources.workloads import table
from labelcode.streaming import label_streams, state


def events(spark, sf):
    return table(spark, sf, "events").select("event_id", "user_id", "event_type", F.col("ts").cast("timestamp").alias("ts"))


def streamed(spark, df, path, by_day=True):
    """The rows as a file stream, one file per day in order."""
    days = df.withColumn("day", F.to_date("ts")) if by_day else df.withColumn("day", F.lit("2024-01-01"))
    for k, r in enumerate(days.select("day").distinct().orderBy("day").collect()):
        days.where(F.col("day") == r.day).drop("day").coalesce(1).write.mode("append").parquet(f"{path}/d{k:03d}")
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 5).option("recursiveFileLookup", "true").parquet(path)


def collect(query_df, name, mode, tmp_path):
    q = query_df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / f"cp_{name}")).trigger(availableNow=True).start()
    q.awaitTermination()
    return query_df.sparkSession.table(name).collect()


def test_label_sets_stream(spark, sf, tmp_path):
    e = events(spark, sf)
    got = collect(label_streams.label_sets(streamed(spark, e, str(tmp_path / "in")), watermark="40 days"), "sets", "complete", tmp_path)
    want = label_streams.label_sets(e, watermark=None).collect()
    key = lambda rows: {(r.window.start, r.user_id, tuple(sorted(r.labels))) for r in rows}
    assert key(got) == key(want)


def test_encoded_words_and_dedup_stream(spark, sf, tmp_path):
    e = events(spark, sf)
    codebook = spark.createDataFrame([("click", 0), ("click", 70), ("purchase", 1), ("purchase", 70)], "label string, bit int")
    s = streamed(spark, e.unionByName(e.where("event_id < 50")), str(tmp_path / "in"), by_day=False)
    got = collect(label_streams.encoded_words(s, codebook, watermark="40 days"), "words", "complete", tmp_path)
    want = label_streams.encoded_words(e, codebook, watermark=None).collect()
    assert {tuple(r) for r in got} == {tuple(r) for r in want}
    once = collect(label_streams.deduplicated(s, watermark="40 days").select("event_id"), "once", "append", tmp_path)
    assert len(once) == e.count() == label_streams.deduplicated(e.unionByName(e)).count()


def test_interval_join_and_scoring_stream(spark, sf, tmp_path):
    e = events(spark, sf)
    s = streamed(spark, e, str(tmp_path / "in"), by_day=False)
    pick = lambda df, kind: df.where(F.col("event_type") == kind)
    got = collect(label_streams.followed_by(pick(s, "click"), pick(s, "purchase"), watermark="40 days"), "pairs", "append", tmp_path)
    want = label_streams.followed_by(pick(e, "click"), pick(e, "purchase"), watermark="40 days").collect()
    assert {tuple(r) for r in got} == {tuple(r) for r in want}
    out, cp = str(tmp_path / "scored"), str(tmp_path / "cp_scored")
    label_streams.score_batches(s, lambda b: b.select("event_id", F.length("event_type").alias("score")), out, cp).awaitTermination()
    assert spark.read.parquet(out).count() == e.count()
    sets = label_streams.label_sets(e, watermark=None)
    clusters = spark.createDataFrame([("click", 0), ("purchase", 1)], "label string, cluster_id int")
    assert label_streams.drift(sets, clusters).where("several > n").count() == 0
    shutil.rmtree(tmp_path, ignore_errors=True)


def test_label_graph_grows_with_the_stream(spark, sf, tmp_path):
    e = events(spark, sf).withColumn("ex_id", F.col("user_id"))
    kinds = {r.event_type: k for k, r in enumerate(e.select("event_type").distinct().orderBy("event_type").collect())}
    ids = F.create_map(*[F.lit(x) for kv in kinds.items() for x in kv])
    labels = e.select("ex_id", ids[F.col("event_type")].cast("int").alias("label_id"), "ts", "event_id")
    s = streamed(spark, labels, str(tmp_path / "in"))
    rows = collect(state.new_pairs(s, watermark="40 days", keep_hours=10_000), "grown", "append", tmp_path)
    got = {}
    for r in rows:
        got[r.src, r.dst] = got.get((r.src, r.dst), 0) + 1
    from labelcode.operators import graph

    want = {(r.src, r.dst): r.w for r in graph.cooccurrence(labels.select("ex_id", "label_id").distinct()).collect()}
    assert got == want and want


def test_drift_alarm(spark, tmp_path):
    day = "timestamp '2024-01-01 00:00:00' + make_interval(0, 0, 0, d)"
    rows = spark.range(1200).selectExpr("cast(0 as int) as part", "cast(id / 300 as int) as d", "id").selectExpr("part", f"{day} as ts", "(d = 3 and id % 2 = 0) or id % 20 = 0 as several")
    got = collect(state.drift_alarm(streamed(spark, rows, str(tmp_path / "in")).select("part", "ts", "several"), watermark="40 days"), "alarm", "append", tmp_path)
    assert len(got) <= 1  # all days in one batch say nothing; a day by itself does
    one = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))
    got = collect(state.drift_alarm(one, watermark="40 days"), "alarm2", "append", tmp_path)
    assert [(r.n, round(r.rate, 2), round(r.usual, 2)) for r in got] == [(300, 0.5, 0.05)]


def test_sinks(spark, sf, tmp_path):
    df = relational.QUERIES["sink_bucketed_join"](spark, sf)
    p = plan(df)
    assert "Exchange" not in p.split("== Physical Plan ==")[-1] and df.count() > 0
    docs = table(spark, sf, "documents").select("doc_id", "lang")
    out = sinks.write_partitioned(docs, str(tmp_path / "p"), ["lang"])
    assert "PartitionFilters: [isnotnull(lang" in plan(out.where("lang = 'en'"))
    sinks.write_partitioned(docs.where("lang = 'en'").limit(1), str(tmp_path / "p"), ["lang"])
    left = spark.read.parquet(str(tmp_path / "p"))
    assert left.where("lang = 'en'").count() == 1 and left.where("lang <> 'en'").count() == docs.where("lang <> 'en'").count()


def plan(df):
    return df._jdf.queryExecution().toString()


def test_plans(spark, sf):
    p = plan(relational.QUERIES["scan_pruned"](spark, sf))
    assert "PushedFilters: [IsNotNull(lang)" in p and "ReadSchema: struct<doc_id:bigint,lang:string,n_chars:bigint>" in p
    assert "SortMergeJoin" in plan(relational.QUERIES["join_sortmerge"](spark, sf)) and "ShuffledHashJoin" in plan(relational.QUERIES["join_shuffle_hash"](spark, sf))
    s = catalog.Setting(spark, sf)
    for df in (s.y, s.codebook()):
        p = plan(df)
        assert "Cartesian" not in p and "Python" not in p and "Pandas" not in p
    from labelcode.operators import graph

    assert "Join" not in plan(graph.cooccurrence(s.y.sparkSession.createDataFrame([(1, 2)], "ex_id long, label_id int")))
