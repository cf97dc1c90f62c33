"""The live tail's final state equals the batch tail."""

from __future__ import annotations

from pyspark.sql import functions as F

from tailaudit.operators import ngram, tail
from tailaudit.plans.audit import tokens_of
from tailaudit.streaming import live

SF = "/root/testdata/sf0.001"


def test_stream_equals_batch(spark, tmp_path):
    rows = spark.read.parquet(f"{SF}/events.parquet").orderBy("ts", "event_id")
    n = rows.count()
    for i, part in enumerate((rows.limit(n // 2), rows.offset(n // 2))):
        part.coalesce(1).write.parquet(str(tmp_path / "in" / f"p{i}"))
    t = tokens_of(spark, SF, "events")
    model = ngram.fit(t)
    grams = model.select(*ngram.GRAM, F.expr(ngram.loss_sql()).alias("nll_u"))
    source = live.read_events(spark, str(tmp_path / "in" / "*"), 1)
    last = live.live_tail(source, grams, str(tmp_path / "tails"))
    assert len(list((tmp_path / "tails").glob("version-*"))) > 1
    batch = tail.top_k(ngram.score(t, model, "off > 0 AND " + tail.STRUCT), (64,))
    j = batch.join(last, "piece_id").collect()
    assert len(j) == batch.count() > 0 and all(r["top64"] == r["tail"] for r in j)
    live.keep_tails(grams, str(tmp_path / "tails"))(spark.createDataFrame([], live.TOKENS), 0)
    assert live.tails_of(spark, str(tmp_path / "tails"), 0).count() == 0


def test_windows_of_events(spark, tmp_path):
    spark.read.parquet(f"{SF}/events.parquet").coalesce(1).write.parquet(str(tmp_path / "in"))
    source = live.read_events(spark, str(tmp_path / "in"))
    query = live.counts(live.deduplicated(source)).writeStream.format("memory").queryName("live_counts").outputMode("append").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "cp")).start()
    query.awaitTermination(300)
    got = {(r["start"].date(), r["event_type"]): r["n"] for r in spark.table("live_counts").collect()}
    rows = spark.read.parquet(f"{SF}/events.parquet").groupBy(F.to_date("ts").alias("d"), "event_type").count().collect()
    days = {d for d, _ in got}
    assert got == {(r["d"], r["event_type"]): r["count"] for r in rows if r["d"] in days} and len(days) > 1


def test_pieces_cut_by_arrow_batches(spark, tmp_path):
    """A piece's rows that come in several slices are ordered as a whole; a table of several files is one batch."""
    from tailaudit.plans.more_workloads import w52

    spark.read.parquet(f"{SF}/events.parquet").repartition(3, "event_id").sortWithinPartitions(F.desc("ts")).write.parquet(str(tmp_path / "events.parquet"))
    t = tokens_of(spark, SF, "events")
    batch = {r["piece_id"]: round(r["top64"], 6) for r in tail.top_k(ngram.score(t, ngram.fit(t), "off > 0 AND " + tail.STRUCT), (64,)).collect()}
    most = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        got = {r["piece_id"]: r["tail"] for r in w52(spark, str(tmp_path)).collect()}
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", most)
    assert got == batch and len(got) > 1
