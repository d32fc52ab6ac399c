"""The online phase on a stream (W13): rows are tested as they come, refreshes happen elsewhere."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..api import SampleKeeper


def deduplicated(stream: DataFrame, key: str, ts: str, delay: str = "1 hour") -> DataFrame:
    """Replayed rows are dropped within the watermark; the time column is cast, as watermarks do
    not take timestamps without a time zone."""
    timed = stream.withColumn("_ts", F.col(ts).cast("timestamp")).withWatermark("_ts", delay)
    return timed.dropDuplicatesWithinWatermark([key]).drop("_ts")


def attach(keeper: SampleKeeper, stream: DataFrame, checkpoint: str, available_now: bool = True):
    """Feed a keeper from a stream. The ledger knows a batch by its query and its id, so a batch that
    is run again after a failure is recorded once, and a stream that starts anew with a fresh
    checkpoint is not taken for the old one."""

    def record(batch: DataFrame, batch_id: int) -> None:
        query = batch.sparkSession.sparkContext.getLocalProperty("sql.streaming.queryId")
        keeper.insert(batch, batch_id, origin=query or checkpoint)

    writer = stream.writeStream.foreachBatch(record).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def _seconds(ts: str):
    return F.timestamp_diff("SECOND", F.expr("TIMESTAMP_NTZ'1970-01-01 00:00:00'"), F.col(ts))


def sliding_rate(candidates: DataFrame, ts: str, width: int = 3600, step: int = 1200) -> DataFrame:
    """Candidates in windows of ``width`` seconds that start every ``step``: (window_start, candidates).
    On a stream the same windows come from ``F.window``."""
    seconds = _seconds(ts)
    last = seconds - F.pmod(seconds, F.lit(step))
    starts = F.explode(F.sequence(F.lit(0), F.lit(-(-width // step) - 1))).alias("_i")
    each = candidates.select(seconds.alias("_s"), last.alias("_last"), starts).withColumn("window_start", F.col("_last") - F.col("_i") * step)
    return each.where(F.col("_s") < F.col("window_start") + width).groupBy("window_start").agg(F.count(F.lit(1)).alias("candidates"))


def session_rate(candidates: DataFrame, key: str, ts: str, gap: int = 1800) -> DataFrame:
    """Candidates of each key's sessions, which end where ``gap`` seconds pass without one."""
    timed = candidates.withColumn("_ts", F.col(ts).cast("timestamp"))
    window = F.session_window("_ts", f"{gap} seconds")
    out = timed.groupBy(key, window.alias("w")).agg(F.count(F.lit(1)).alias("candidates"))
    return out.select(key, F.unix_timestamp("w.start").alias("session_start"), "candidates")


def strata_counts(stream: DataFrame, stratum: str):
    """Rows seen of each stratum, kept as state: (stratum, pos) for each row, numbered from 1 in its
    stratum. The state of a stratum is one number."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    shape = stream.schema.simpleString()[7:-1] + ", stratum_pos:bigint"
    shape = ", ".join(x.replace(":", " ", 1) for x in shape.split(","))

    def number(key, frames, state: GroupState):
        seen = state.get[0] if state.exists else 0
        for pdf in frames:
            pdf = pdf.copy()
            pdf["stratum_pos"] = range(seen + 1, seen + len(pdf) + 1)
            seen += len(pdf)
            yield pd.DataFrame(pdf)
        state.update((seen,))

    return stream.groupBy(stratum).applyInPandasWithState(number, shape, "seen long", "append", GroupStateTimeout.NoTimeout)


def candidate_rate(candidates: DataFrame, ts: str, width: int = 3600) -> DataFrame:
    """Candidates in windows of ``width`` seconds: (window_start in seconds, candidates)."""
    seconds = _seconds(ts)
    return candidates.groupBy((seconds - seconds % width).alias("window_start")).agg(F.count(F.lit(1)).alias("candidates"))
