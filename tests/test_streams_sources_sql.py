import pytest
from pyspark.sql import functions as F

from bitextforge import sources, sqlapi
from bitextforge.operators import monitor
from bitextforge.plans import fixtures as fx
from bitextforge.streaming import jobs

SF = "/root/testdata/sf0.001"


def drain(query):
    query.processAllAvailable()
    query.stop()


def test_stream_cleaning_equals_batch(spark, tmp_path):
    bt = fx.reply_pairs(spark, SF).withColumn("src_lang", F.lit("a")).withColumn("tgt_lang", F.lit("b"))
    bt.repartition(3).write.parquet(str(tmp_path / "in"))
    out = jobs.clean_stream(jobs.read_files(spark, str(tmp_path / "in"), bt))
    jobs.idempotent_sink(out, str(tmp_path / "out"), str(tmp_path / "ck")).awaitTermination(120)
    want = {r.pair_id for r in jobs.clean_stream(bt).collect()}
    assert {r.pair_id for r in spark.read.parquet(str(tmp_path / "out")).collect()} == want


def test_stream_windows_and_dedup(spark, tmp_path):
    e = fx.read(spark, SF, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    e.orderBy("ts").coalesce(1).write.parquet(str(tmp_path / "in"))
    s = jobs.read_files(spark, str(tmp_path / "in"), e)
    drain(jobs.windows(s, "tumbling").writeStream.outputMode("complete").format("memory").queryName("bf_tumbling").start())
    got = {(r.start, r.event_type, r.n) for r in spark.table("bf_tumbling").collect()}
    assert got == {(r.start, r.event_type, r.n) for r in jobs.windows(e, "tumbling").collect()}
    twice = jobs.read_files(spark, str(tmp_path / "in"), e)
    drain(jobs.dedup_stream(twice.union(jobs.read_files(spark, str(tmp_path / "in"), e)), "event_id").writeStream.format("memory").queryName("bf_once").start())
    assert spark.table("bf_once").count() == e.count()


def test_stream_early_stop_equals_batch(spark, tmp_path):
    log = fx.checkpoints(spark, SF).withColumn("ts", F.col("ts").cast("timestamp"))
    log.coalesce(1).write.parquet(str(tmp_path / "in"))
    s = jobs.read_files(spark, str(tmp_path / "in"), log)
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        drain(jobs.early_stop_stream(s, 5).writeStream.format("memory").queryName("bf_stops").start())
        got = {(r.run_id, r.stop_step, r.best_step) for r in spark.table("bf_stops").collect()}
    except Exception as e:  # the state protocol needs a package that some installations lack
        if "protobuf" in str(e) or "google" in str(e):
            pytest.skip("stateful pandas processing is not installed here")
        raise
    assert got == {(r.run_id, r.stop_step, r.best_step) for r in monitor.stop_point(log, 5).where("stopped").collect()}


def test_sources_round_trip(spark, tmp_path):
    (tmp_path / "a.es").write_text("uno\ndos\n\ncuatro\n")
    (tmp_path / "a.en").write_text("one\ntwo\nthree\nfour\n")
    bt = sources.read_aligned(spark, str(tmp_path / "a.es"), str(tmp_path / "a.en"), "es", "en")
    assert [(r.src, r.tgt) for r in bt.orderBy("line").collect()] == [("uno", "one"), ("dos", "two"), ("", "three"), ("cuatro", "four")]
    man = sources.write_shards(bt, str(tmp_path / "shards"), 3)
    assert man.agg(F.sum("pairs")).first()[0] == 4
    assert {(r.src or "", r.tgt) for r in sources.read_shards(spark, str(tmp_path / "shards")).collect()} == {(r.src, r.tgt) for r in bt.collect()}
    sources.write_partitioned(bt, str(tmp_path / "pq"))
    assert sources.read_parquet(spark, str(tmp_path / "pq")).where("tgt_lang = 'en'").count() == 4


def test_sql_functions(spark):
    sqlapi.register(spark, segments=fx.segments(spark, SF))
    r = spark.sql("select bf_tokenize('ab 12') t, bf_alpha_share('ab12') s, bf_side_similarity('abcd','abcx') d, bf_ngrams(array('a','b','c'), 2) g, (select count(*) from segments) n").first()
    assert (list(r.t), r.s, r.d, list(r.g)) == (["ab", "1", "2"], 0.5, 0.75, ["a b", "b c"]) and r.n > 0
