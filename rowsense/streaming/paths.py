"""Best paths of tables whose rows arrive one by one, a static side joined to a stream, and a drift monitor.

A label is given as soon as it can no longer change: when the best paths to every label of the latest row
share it. Labels given in earlier batches, those of this batch and the open rest together are the batch result.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..common import table
from ..plans import structure as S
from .events import read_events, run_once

PATHS = "table_id long, n_rows long, piece string, tail string, late long"
STATE = "scores array<bigint>, back array<bigint>, given bigint, n_rows bigint, seen bigint"

# a fixed integer model of turns
TURN_LABELS = ["S", "U", "A"]
TURN_EMIT = {"S": "case when turn = 0 then 9 else 0 end", "U": "case when coalesce(text, '') like '%?' then 8 else 2 end", "A": "case when length(coalesce(text, '')) >= 120 then 7 else 3 end"}
TURN_TRANS = [[0, 6, 1], [1, 2, 7], [0, 7, 1]]
TURN_START = [6, 3, 0]
TURN_END = [0, 1, 4]


class OpenPath:
    """Scores of the latest row's labels and the back pointers of the rows whose label may still change."""

    def __init__(self, trans, start, end, scores=(), back=()):
        self.trans, self.start, self.end = (np.asarray(x, np.int64) for x in (trans, start, end))
        k = len(self.start)
        self.scores = np.asarray(scores, np.int64)
        self.back = [np.asarray(back[i : i + k], np.int64) for i in range(0, len(back), k)]
        self.fresh = not len(self.scores)

    def add(self, e) -> None:
        e = np.asarray(e, np.int64)
        if self.fresh:
            self.scores, self.fresh = self.start + e, False
            self.back.append(np.zeros(len(e), np.int64))
            return
        m = self.scores[:, None] + self.trans
        self.back.append(m.argmax(0))
        self.scores = m.max(0) + e

    def _walk(self, label: int, rows: int) -> list[int]:
        """Labels of the first ``rows`` open rows, when the last of them has this label."""
        out = [label] if rows else []
        for b in self.back[rows - 1 : 0 : -1] if rows else []:
            out.append(int(b[out[-1]]))
        return out[::-1]

    def settle(self) -> list[int]:
        """Take out the labels that no later row can change."""
        alive = np.arange(len(self.start))
        for t in range(len(self.back) - 1, 0, -1):
            alive = np.unique(self.back[t][alive])
            if len(alive) == 1:
                out = self._walk(int(alive[0]), t)
                self.back = self.back[t:]
                return out
        return []

    def tail(self) -> list[int]:
        """Labels of the open rows, if the table ended here."""
        return self._walk(int((self.scores + self.end).argmax()), len(self.back)) if self.back else []


def best_paths(rows: DataFrame, labels: list[str], trans, start, end) -> DataFrame:
    """Labels of the rows (table_id, row_no, e) of a stream, piece by piece.

    A row before the latest one of its table is late: counted, not labelled. Rows without an id, place
    or emissions are left out. The state of a table is its open rows only.
    """

    def step(key, frames, state):
        import pandas as pd

        scores, back, given, n, seen = state.get if state.exists else ([], [], 0, 0, -(2**62))
        path = OpenPath(trans, start, end, list(scores), list(back))
        got = pd.concat(list(frames)).sort_values("row_no", kind="stable")
        late = 0
        for at, e in zip(got["row_no"].tolist(), got["e"]):
            if at <= seen:
                late += 1
                continue
            path.add(e)
            seen, n = at, n + 1
        text = lambda ids: "".join(labels[i] for i in ids)
        piece = text(path.settle())
        state.update((path.scores.tolist(), [int(x) for b in path.back for x in b], given + len(piece), n, seen))
        yield pd.DataFrame({"table_id": [key[0]], "n_rows": [n], "piece": [piece], "tail": [text(path.tail())], "late": [late]})

    good = rows.where("table_id is not null and row_no is not null and e is not null").select(F.col("table_id").cast("long"), F.col("row_no").cast("long"), "e")
    return good.groupBy("table_id").applyInPandasWithState(step, PATHS, STATE, "append", "NoTimeout")


def joined_paths(pieces: DataFrame) -> DataFrame:
    """Whole label texts of the pieces: all that was given, then the latest open rest."""
    given = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("n_rows", "piece"))), lambda p: p["piece"]), "")
    return pieces.groupBy("table_id").agg(F.concat(given, F.max_by("tail", "n_rows")).alias("labels"))


def turn_rows(turns: DataFrame) -> DataFrame:
    e = F.array(*[F.expr(TURN_EMIT[x]).cast("long") for x in TURN_LABELS])
    return turns.select(F.col("conv_id").alias("table_id"), F.col("turn").alias("row_no"), e.alias("e"))


def stream_paths(spark: SparkSession, d: str) -> DataFrame:
    schema = table(spark, d, "conversations").schema
    turns = spark.readStream.schema(schema).parquet(f"{d}/conversation[s].parquet")
    return joined_paths(run_once(best_paths(turn_rows(turns), TURN_LABELS, TURN_TRANS, TURN_START, TURN_END)))


def stream_join(spark: SparkSession, d: str) -> DataFrame:
    """Each event with the segment of its customer: a stream joined to a static table."""
    static = table(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return run_once(read_events(spark, f"{d}/event[s].parquet").join(static, "user_id", "left").select("event_id", "c_mktsegment"))


def drift(spark: SparkSession, d: str) -> DataFrame:
    """Share of every class in a day's events, in millionths, and its change from the day before that had it."""
    from pyspark.sql import Window as W

    days = read_events(spark, f"{d}/event[s].parquet").withWatermark("ts", "365 days").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"))
    n = run_once(days.select(F.to_date("w.start").alias("day"), "event_type", "n"), "update").groupBy("day", "event_type").agg(F.max("n").alias("n"))
    share = F.expr("(1000000 * n) div sum(n) over (partition by day)")
    rows = n.select("day", "event_type", share.alias("share"))
    return rows.withColumn("change", F.col("share") - F.lag("share").over(W.partitionBy("event_type").orderBy("day")))


def queries() -> dict:
    return {"op_stream_paths": stream_paths, "op_stream_join": stream_join, "op_stream_drift": drift}


def oracle_sql() -> dict:
    e = ", ".join(f"cast({TURN_EMIT[x]} as bigint) as e{j}" for j, x in enumerate(TURN_LABELS))
    rows = f"e as (select conv_id as table_id, row_number() over (partition by conv_id order by turn) - 1 as row_no, {e} from conversations)"
    return {
        "op_stream_paths": S.path_sql(rows, TURN_LABELS, TURN_TRANS, TURN_START, TURN_END),
        "op_stream_join": "select event_id, c_mktsegment from events left join customer on c_custkey = user_id",
        "op_stream_drift": "with n as (select cast(ts as date) as day, event_type, count(*) as n from events group by 1, 2), s as (select day, event_type, cast(1000000 * n // sum(n) over (partition by day) as bigint) as share from n) select *, share - lag(share) over (partition by event_type order by day) as change from s",
    }
