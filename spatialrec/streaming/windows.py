"""Windowed counts that read a stream or a table alike, and the stateful continuous query."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _marked(events: DataFrame, late: str, ts: str = "ts") -> DataFrame:
    """A stream with its watermark, which needs a time with a zone: one without is taken in the session's."""
    return events.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, late) if events.isStreaming else events


def tumbling(events: DataFrame, width: str, late: str = "1 hour") -> DataFrame:
    out = _marked(events, late).groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return out.select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, width: str, step: str, late: str = "1 hour") -> DataFrame:
    out = _marked(events, late).groupBy(F.window("ts", width, step).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return out.select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str, late: str = "1 hour") -> DataFrame:
    out = _marked(events, late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return out.select("user_id", F.col("w.start").alias("start"), "n")


def crossing_stream(moves: DataFrame) -> DataFrame:
    """Streaming twin of the crossings: state per user is the last region; silence inside it.

    moves: (user_id, ts, event_id, region), rows of one batch in any order.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(key, batches, state: GroupState):
        last = state.get[0] if state.exists else None
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        out = []
        for r in rows.itertuples(index=False):
            if last is None or r.region != last:
                out.append((key[0], r.event_id, r.region, last))
                last = r.region
        state.update((last,))
        frame = pd.DataFrame(out, columns=["user_id", "event_id", "region", "before"])
        yield frame.astype({"before": "Int64"})

    return moves.groupBy("user_id").applyInPandasWithState(step, "user_id long, event_id long, region long, before long", "region long", "append", GroupStateTimeout.NoTimeout)


def answer_stream(moves: DataFrame, answers: DataFrame) -> DataFrame:
    """The continuous query as a stream: a full answer on arrival, silence inside a region, differences on crossing.

    moves: a stream of (user_id, ts, event_id, region), the region already climbed to a maintained cell.
    answers: a table (user_id, region, items) of the current pyramid, joined as the stream comes in. State per
    user: the last region, its answer, and the time of the last move; older moves that come later are not answered.
    Output: (user_id, event_id, op, item_id), equal to the batch form when moves come in order.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    none = F.array().cast("array<bigint>")
    told = moves.join(answers, ["user_id", "region"], "left").select("user_id", "ts", "event_id", "region", F.coalesce("items", none).alias("items"))

    def step(key, batches, state: GroupState):
        last, old, at, event = state.get if state.exists else (None, [], None, None)
        rows, out = pd.concat(list(batches)).sort_values(["ts", "event_id"]), []
        for r in rows.itertuples(index=False):
            now = (r.ts.value, r.event_id)
            if at is not None and now <= (at, event):
                continue  # late: a newer place was answered already
            at, event = now
            if last is None or r.region != last:
                items = [int(i) for i in r.items]
                out += [(key[0], r.event_id, "add", i) for i in items if i not in old] + [(key[0], r.event_id, "remove", i) for i in old if i not in items]
                last, old = int(r.region), items
        state.update((last, old, at, event))
        yield pd.DataFrame(out, columns=["user_id", "event_id", "op", "item_id"])

    schema = "user_id long, event_id long, op string, item_id long"
    return told.groupBy("user_id").applyInPandasWithState(step, schema, "region long, items array<long>, at long, event long", "append", GroupStateTimeout.NoTimeout)


def deduped(events: DataFrame, late: str = "1 hour", keys: tuple[str, ...] = ("event_id",)) -> DataFrame:
    """Each event once: within the watermark for a stream, over all rows for a table."""
    return _marked(events, late).dropDuplicatesWithinWatermark(list(keys)) if events.isStreaming else events.dropDuplicates(list(keys))


def joined_within(left: DataFrame, right: DataFrame, key: str, seconds: int, late: str = "1 hour") -> DataFrame:
    """Stream-stream interval join: right rows at most `seconds` after a left row of the same key.

    left: (key, ts, left_id), right: (key, ts, right_id). Both watermarks bound the state.
    """
    a = left.select(F.col(key).alias("_k"), F.col("ts").alias("lt"), "left_id")
    b = right.select(key, F.col("ts").alias("rt"), "right_id")
    a, b = _marked(a, late, "lt"), _marked(b, late, "rt")
    near = (F.col("_k") == F.col(key)) & (F.col("rt") >= F.col("lt")) & (F.col("rt") <= F.col("lt") + F.expr(f"INTERVAL {seconds} SECOND"))
    return a.join(b, near).select(key, "left_id", "right_id")
