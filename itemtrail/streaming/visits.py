"""Cleansing of a reading stream: one state a tag, closed visits out, late readings marked."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

OUT = "tag long, loc string, t_in timestamp, t_out timestamp, n_reads long, late boolean"


class Runs(StatefulProcessor):
    """State: place, t_in, t_last, n of the open visit.  A reading elsewhere closes it; so does the
    watermark's passing t_last by ``idle`` milliseconds.  A reading older than t_last is late."""

    def __init__(self, idle_ms: int):
        self.idle_ms = idle_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.open = handle.getValueState("open", "loc string, t_in timestamp, t_last timestamp, n long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        frame = pd.concat(list(rows)).sort_values(["ts", "loc"])
        now = self.open.get() if self.open.exists() else None
        out = []
        for loc, ts in zip(frame["loc"], frame["ts"], strict=True):
            if now is not None and ts < pd.Timestamp(now[2]):
                out.append((key[0], loc, ts, ts, 1, True))
            elif now is not None and loc == now[0]:
                now = (loc, now[1], ts.to_pydatetime(), now[3] + 1)
            else:
                if now is not None:
                    out.append((key[0], now[0], now[1], now[2], now[3], False))
                now = (loc, ts.to_pydatetime(), ts.to_pydatetime(), 1)
        self.open.update(now)
        for t in self.handle.listTimers():
            self.handle.deleteTimer(t)
        self.handle.registerTimer(int(pd.Timestamp(now[2]).timestamp() * 1000) + self.idle_ms)
        yield pd.DataFrame(out, columns=["tag", "loc", "t_in", "t_out", "n_reads", "late"])

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        if self.open.exists():
            loc, t_in, t_last, n = self.open.get()
            self.open.clear()
            yield pd.DataFrame([(key[0], loc, t_in, t_last, n, False)], columns=["tag", "loc", "t_in", "t_out", "n_reads", "late"])

    def close(self) -> None:
        pass


def visits_stream(readings: DataFrame, watermark: str = "1 hour", idle_ms: int = 365 * 24 * 3600 * 1000) -> DataFrame:
    """Closed visits of a stream of (tag, loc, ts as timestamp).  Needs the RocksDB state store."""
    return readings.withWatermark("ts", watermark).groupBy("tag").transformWithStateInPandas(
        statefulProcessor=Runs(idle_ms), outputStructType=OUT, outputMode="Append", timeMode="EventTime"
    )


def ingest(visits: DataFrame, path: str, checkpoint: str):
    """Append closed visits to Parquet, one folder a batch, so a repeated batch replaces itself."""

    def write(df: DataFrame, batch: int) -> None:
        df.write.mode("overwrite").parquet(f"{path}/batch={batch}")

    return visits.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
