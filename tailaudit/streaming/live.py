"""Live structural tails over an event stream, with state bounded by k losses a piece.

A stream of events becomes lattice tokens by a small state per piece; each batch joins the static model, and a table
keeps, per piece, the k largest losses, so that the last version equals the batch result. Late rows beyond the
watermark are dropped; repeated events are dropped inside it.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.window import Window

from tailaudit.operators import tokens

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, per_trigger: int = 1) -> DataFrame:
    """Events of the Parquet files in a folder as they appear."""
    rows = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).parquet(path)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def watermarked(events: DataFrame, delay: str) -> DataFrame:
    """The events with a watermark; one that they have already stays, as Spark allows only one."""
    return events if "spark.watermarkDelayMs" in events.schema["ts"].metadata else events.withWatermark("ts", delay)


def deduplicated(events: DataFrame, delay: str = "1 day") -> DataFrame:
    return watermarked(events, delay).dropDuplicatesWithinWatermark(["event_id"])


def counts(events: DataFrame, window: str = "1 day", slide: str | None = None, delay: str = "1 day") -> DataFrame:
    """Events and mean value per type and tumbling (or sliding) window."""
    at = F.window("ts", window, slide) if slide else F.window("ts", window)
    return watermarked(events, delay).groupBy(at.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.avg("value").alias("mean_value")).select(F.col("w.start").alias("start"), "event_type", "n", "mean_value")


def sessions(events: DataFrame, gap: str = "30 minutes", delay: str = "1 day") -> DataFrame:
    return watermarked(events, delay).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


TOKENS = "piece_id bigint, pos bigint, off int, tok string, h1 string, h2 string, is_struct boolean"


def live_tokens(events: DataFrame) -> DataFrame:
    """Lattice tokens with their contexts, made as events arrive.

    The state of a piece is its last event's time, its position and two tokens; events of a piece must arrive in order
    of time, batch by batch. Inside a batch they are put in order, so a piece's events of one batch must fit a task.
    """
    gaps = tokens.GAPS

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last, pos, h1, h2 = state.get if state.exists else (None, 0, tokens.START, tokens.START)
        columns = ["ts", "event_id", "event_type", "value"]
        # A piece's rows may come in several slices, cut where an Arrow batch is full and in no order.
        rows = [r for part in batches for r in part[columns].itertuples(index=False, name=None)]
        out = []
        for ts, _, kind, value in sorted(rows, key=lambda r: (r[0], r[1])):
            us = ts.value // 1000
            made = [] if last is not None and us // 86_400_000_000 == last // 86_400_000_000 else [("BAR", True)]
            minutes = 0 if last is None else (us - last) // 60_000_000
            made.append((f"POS_{us % 86_400_000_000 // 7_200_000_000}", True))
            made.append((f"TMP_{next((i for i, g in enumerate(gaps) if minutes < g), len(gaps))}", True))
            made += [(f"TYP_{kind}", False)] if kind is not None else []
            made += [(f"VAL_{min(15, int(value // 10))}", False)] if value is not None and value == value else []
            last = us
            for tok, structural in made:
                off = pos % 1024
                out.append((key[0], pos, off, tok, h1 if off >= 1 else tokens.START, h2 if off >= 2 else tokens.START, structural))
                h2, h1, pos = h1, tok, pos + 1
        if out:
            yield pd.DataFrame(out, columns=["piece_id", "pos", "off", "tok", "h1", "h2", "is_struct"])
        state.update((last, pos, h1, h2))

    return events.groupBy("user_id").applyInPandasWithState(step, TOKENS, "last bigint, pos bigint, h1 string, h2 string", "append", GroupStateTimeout.NoTimeout)


def keep_tails(model: DataFrame, folder: str, k: int = 64) -> Callable[[DataFrame, int], None]:
    """A foreachBatch sink: joins a batch's structural tokens with the static model (h2, h1, tok, nll_u) and merges each
    piece's k largest losses into a table, one version per batch; a batch that is run again writes its version again."""

    def merge(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        losses = batch.where("is_struct AND off > 0").join(model, ["h2", "h1", "tok"]).select("piece_id", "pos", "nll_u")
        if number:
            losses = losses.unionByName(spark.read.parquet(f"{folder}/version-{number - 1}"))
        order = Window.partitionBy("piece_id").orderBy(F.desc("nll_u"), "pos")
        losses.withColumn("r", F.row_number().over(order)).where(F.col("r") <= k).drop("r").write.mode("overwrite").parquet(f"{folder}/version-{number}")

    return merge


def tails_of(spark: SparkSession, folder: str, number: int) -> DataFrame:
    """piece_id, n and the tail mean after batch `number`."""
    rows = spark.read.parquet(f"{folder}/version-{number}")
    return rows.groupBy("piece_id").agg(F.count(F.lit(1)).alias("n"), (F.floor(F.sum("nll_u") / F.count(F.lit(1))) / 1e6).alias("tail"))


def live_tail(events: DataFrame, model: DataFrame, folder: str, k: int = 64) -> DataFrame:
    """The tails of all events that a stream holds by now: piece_id, n, tail."""
    query = live_tokens(events).writeStream.foreachBatch(keep_tails(model.select("h2", "h1", "tok", "nll_u"), folder, k)).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    return tails_of(events.sparkSession, folder, query.lastProgress["batchId"])
