"""Keeping an index fresh from a stream of change rows."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from tidelake.operators.updates import insert
from tidelake.plans.zones import ZonedIndex


class IndexMaintainer:
    """Appends each micro-batch of records (rid, tl, th, a) as a delta segment. A batch id is applied once, so replays do no harm.

    Late rows are inserted as any other: the index is by validity, not by arrival.
    """

    def __init__(self, index: ZonedIndex):
        self.index, self.done = index, -1

    def apply(self, batch: DataFrame, batch_id: int) -> None:
        if batch_id > self.done and not batch.isEmpty():
            self.index = insert(self.index, batch.dropDuplicates(["rid"]))
        self.done = max(self.done, batch_id)

    def start(self, stream: DataFrame, checkpoint: str) -> StreamingQuery:
        return stream.writeStream.foreachBatch(self.apply).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


VERSION_SCHEMA = "key bigint, rid bigint, tl bigint, th bigint, a double"


def close_versions(changes: DataFrame) -> DataFrame:
    """Streaming change rows (key, rid, tl, a) to closed versions: a key's open version ends where its next change starts.

    State is one open version for each key. A change older than the open version closes itself at that version's start.
    """

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(batches)).sort_values(["tl", "rid"])
        now = state.get if state.exists else None
        out = []
        for r in rows.itertuples():
            row = (int(r.rid), int(r.tl), float(r.a))
            if now is None:
                now = row
            elif (row[1], row[0]) < (now[1], now[0]):
                out.append((key[0], row[0], row[1], now[1], row[2]))
            else:
                out.append((key[0], now[0], now[1], row[1], now[2]))
                now = row
        state.update(now)
        yield pd.DataFrame(out, columns=["key", "rid", "tl", "th", "a"])

    return changes.groupBy("key").applyInPandasWithState(step, VERSION_SCHEMA, "rid bigint, tl bigint, a double", "append", GroupStateTimeout.NoTimeout)


def valid_counts(stream: DataFrame, ts: str, late: str, window: str, slide: str | None = None) -> DataFrame:
    """Windowed counts of arriving records with a watermark."""
    w = F.window(ts, window, slide) if slide else F.window(ts, window)
    return stream.withWatermark(ts, late).groupBy(w).agg(F.count("*").alias("n"), F.sum("value").alias("value"))


def session_counts(stream: DataFrame, ts: str, key: str, late: str, gap: str) -> DataFrame:
    return stream.withWatermark(ts, late).groupBy(F.session_window(ts, gap), key).agg(F.count("*").alias("n"))


def once(stream: DataFrame, ts: str, late: str, ident: str = "rid") -> DataFrame:
    """Rows of an id already seen within the watermark are dropped."""
    return stream.withWatermark(ts, late).dropDuplicatesWithinWatermark([ident])
