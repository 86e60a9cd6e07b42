"""Change log and data deltas as streams."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CHANGE = "change_id string, ts timestamp, source_id string, kind string, relation string, column_name string, new_name string, new_type string"


def distinct_changes(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each change once: repeated ids within the watermark are dropped, and so are changes that come later than it."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["change_id"])


def repair_stream(stream: DataFrame, elements: DataFrame, log_path: str, checkpoint: str, repair: Callable[[DataFrame], DataFrame] | None = None, late: str = "1 hour"):
    """Find the views that each change hurts and append them (or what repair makes of them) to the repair log.

    A batch writes a folder of its own name and replaces it if it is run again, so a restart logs nothing twice.
    """
    from viewmend.views import affected_views

    def handle(batch: DataFrame, batch_id: int) -> None:
        hurt = affected_views(elements, batch)
        (repair(hurt) if repair is not None else hurt).withColumn("batch_id", F.lit(batch_id)).write.mode("overwrite").parquet(f"{log_path}/batch={batch_id}")

    return distinct_changes(stream, late).writeStream.foreachBatch(handle).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def _timed(events: DataFrame) -> DataFrame:
    return events.withColumn("ts", F.col("ts").cast("timestamp"))  # a zoneless time has no watermark


def tumbling(events: DataFrame, size: str = "1 day", late: str | None = None) -> DataFrame:
    """(window_start, event_type, n) of data deltas; works on a stream (give late) and on a table."""
    rows = _timed(events)
    rows = rows.withWatermark("ts", late) if late else rows
    return rows.groupBy(F.window("ts", size), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("window_start"), "event_type", "n")


def sliding(events: DataFrame, size: str = "2 days", step: str = "1 day", late: str | None = None) -> DataFrame:
    rows = _timed(events)
    rows = rows.withWatermark("ts", late) if late else rows
    return rows.groupBy(F.window("ts", size, step), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("window_start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "6 hours", late: str | None = None) -> DataFrame:
    """(window_start, user_id, n): a user's deltas with less than the gap between neighbours."""
    rows = _timed(events)
    rows = rows.withWatermark("ts", late) if late else rows
    return rows.groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("session_window.start").alias("window_start"), "user_id", "n")


def live_versions(stream: DataFrame) -> DataFrame:
    """(relation, version, last_change) as the changes of each relation are seen; state is two values per relation."""
    return stream.groupBy("relation").agg(F.count(F.lit(1)).alias("version"), F.max("ts").alias("last_change"))


def live_schemas(stream: DataFrame, known: dict[str, list[str]]) -> DataFrame:
    """(relation, version, columns, alive) of each relation that a change concerns, as its changes come; a custom state per relation.

    known: the columns of relations before the stream, which are metadata. Changes of one trigger are taken in the
    order of their times, then of their ids; a relation that goes keeps its state, so that it may come back.
    """
    from pyspark.sql.streaming.state import GroupStateTimeout

    shape = "version long, columns array<string>, alive boolean"

    def advance(key, frames, state):
        import pandas as pd

        version, columns, alive = state.get if state.exists else (0, list(known.get(key[0], [])), key[0] in known)
        columns = list(columns)
        changes = pd.concat(list(frames)).sort_values(["ts", "change_id"])
        for kind, column, new in changes[["kind", "column_name", "new_name"]].itertuples(index=False):
            version += 1
            if kind in ("drop_relation", "add_relation"):
                alive = kind == "add_relation"
            elif kind == "drop_column":
                columns = [c for c in columns if c != column]
            elif kind == "add_column":
                columns = [*columns, column]
            elif kind == "rename_column":
                columns = [new if c == column else c for c in columns]
        state.update((version, columns, alive))
        yield pd.DataFrame({"relation": [key[0]], "version": [version], "columns": [columns], "alive": [alive]})

    return stream.groupBy("relation").applyInPandasWithState(advance, f"relation string, {shape}", shape, "update", GroupStateTimeout.NoTimeout)
