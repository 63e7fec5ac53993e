"""Streams: windowed class counts with late data, de-duplication, and labelling of whole tables.

A table that arrives whole is labelled by the same stateless code as in batch, so a stream and a
batch agree; windows close by watermark, and later rows are dropped.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..common import scratch_path

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str) -> DataFrame:
    return spark.readStream.schema(EVENTS).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def class_counts(events: DataFrame, width: str = "1 hour", late: str = "10 minutes", slide: str | None = None) -> DataFrame:
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("at"), "event_type", "n")


def session_counts(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    """Runs of a user's events without a gap: pseudo-tables of a stream."""
    return events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("at"), "n")


def deduplicated(events: DataFrame, keys: list[str], late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(keys)


PIECES = "user_id long, seq long, piece string, late long"


def run_pieces(events: DataFrame) -> DataFrame:
    """Labels of each user's events with runs collapsed, piece by piece as they arrive.

    State of a user: the last label, the number of labels given so far, the latest time. A piece is
    what a batch adds; pieces in order of ``seq`` are the batch result. Events before the latest time
    are late: they are counted, not labelled. State does not grow with the stream, but with its users.
    """

    def step(key, frames, state):
        import pandas as pd

        last, seq, seen = state.get if state.exists else ("", 0, -(2**62))
        got = pd.concat(list(frames)).sort_values(["us", "event_id"])
        late = int((got["us"] < seen).sum())
        out = []
        for label in got.loc[got["us"] >= seen, "label"]:
            if label != last:
                out.append(label)
                last = label
        state.update((last, seq + len(out), max(seen, int(got["us"].max()))))
        yield pd.DataFrame({"user_id": [key[0]], "seq": [seq], "piece": ["".join(out)], "late": [late]})

    rows = events.where("user_id is not null and ts is not null").select("user_id", "event_id", F.unix_micros("ts").alias("us"), F.coalesce(F.substring("event_type", 1, 2), F.lit("")).alias("label"))
    return rows.groupBy("user_id").applyInPandasWithState(step, PIECES, "last string, seq long, seen long", "append", "NoTimeout")


def run_once(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Everything available now, written to the shared folder; batches are written whole or not at all."""
    spark = stream.sparkSession
    out, state = scratch_path(spark, "stream-out"), scratch_path(spark, "stream-state")

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", state).foreachBatch(write).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{out}/batch=*")


def queries() -> dict:
    def counts(spark, d):
        """Complete counts of a stream over the event file; the same as the batch query."""
        return _latest(run_once(class_counts(read_events(spark, f"{d}/event[s].parquet"), late="365 days"), "update"))

    def closed(spark, d):
        """Windows that the watermark has closed, each given once."""
        return run_once(class_counts(read_events(spark, f"{d}/event[s].parquet")))

    def first_seen(spark, d):
        """The first event of each user and class; later ones are dropped while the watermark holds the key."""
        return run_once(deduplicated(read_events(spark, f"{d}/event[s].parquet"), ["user_id", "event_type"], "365 days").select("user_id", "event_type"))

    def labels(spark, d):
        """Whole tables that arrive as records, each labelled by the best path alone: no state, native expressions."""
        from ..operators import crf
        from ..plans import structure as S

        folder = scratch_path(spark, "tables")
        S.demo_tables(spark, d).write.parquet(folder)
        tables = spark.readStream.schema("table_id long, es array<array<bigint>>").parquet(folder)
        return run_once(tables.select("table_id", crf.native_path(F.col("es"), S.TRANS, S.START, S.END, S.LABELS).alias("labels")))

    def patterns(spark, d):
        """Patterns of the stateful operator, put together; the same as the batch query."""
        pieces = run_once(run_pieces(read_events(spark, f"{d}/event[s].parquet")))
        return pieces.groupBy("user_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("seq", "piece"))), lambda p: p["piece"]), "").alias("pattern"))

    return {"op_stream_label": labels, "op_stream_tumbling": counts, "op_stream_late": closed, "op_stream_dedup": first_seen, "op_stream_state": patterns}


def _latest(updates: DataFrame) -> DataFrame:
    return updates.groupBy("at", "event_type").agg(F.max("n").alias("n"))


def oracle_sql() -> dict:
    hours = "select date_trunc('hour', ts) as at, event_type, count(*) as n from events group by 1, 2"
    from ..plans.structure import viterbi_sql

    return {"op_stream_label": viterbi_sql(), 
        "op_stream_tumbling": hours,
        "op_stream_late": f"select * from ({hours}) where \"at\" + interval 1 hour <= (select max(ts) - interval 10 minute from events)",
        "op_stream_dedup": "select distinct user_id, event_type from events",
        "op_stream_state": "select user_id, string_agg(label, '' order by ts, event_id) as pattern from (select *, lag(label) over (partition by user_id order by ts, event_id) as before from (select user_id, ts, event_id, substr(event_type, 1, 2) as label from events)) where before is null or before <> label group by user_id",
    }
