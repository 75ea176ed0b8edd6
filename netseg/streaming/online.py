"""Streams: windowed moments, and segments closed as the stream goes."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from .. import cuts
from ..config import NetsegConfig
from ..functions.expressions import outer_products
from ..packed import pack, unpack, width

SEGMENTS = "series_id string, t_start long, t_end long, n long, sxx array<double>, closed boolean, version long"
STATE_STORE = "spark.sql.streaming.stateStore.providerClass"
ROCKSDB = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def watermarked(stream: DataFrame, time: str = "ts", late: str = "1 hour") -> DataFrame:
    """Event time as TIMESTAMP, which a watermark needs, with the watermark on it."""
    return stream.withColumn(time, F.col(time).cast("timestamp")).withWatermark(time, late)


def windowed_moments(stream: DataFrame, p: int, length: str = "1 day", slide: str | None = None, time: str = "ts") -> DataFrame:
    """Moments of tumbling or sliding windows; state is one row a window and series."""
    window = F.window(time, length, slide) if slide else F.window(time, length)
    sums = [F.sum(c).alias(f"q{i}") for i, c in enumerate(outer_products("x", p))]
    found = stream.groupBy(window.alias("w"), "series_id").agg(F.count(F.lit(1)).alias("n"), *sums)
    return found.select("series_id", F.col("w.start").alias("w_start"), "n", F.array(*[f"q{i}" for i in range(width(p))]).alias("sxx"))


def session_counts(stream: DataFrame, gap: str = "30 minutes", time: str = "ts") -> DataFrame:
    found = stream.groupBy(F.session_window(time, gap).alias("w"), "series_id").agg(F.count(F.lit(1)).alias("n"))
    return found.select("series_id", F.col("w.start").alias("w_start"), "n")


def first_of_each(stream: DataFrame, keys: list[str]) -> DataFrame:
    """Repeated deliveries within the watermark count once."""
    return stream.dropDuplicatesWithinWatermark(keys)


class SegmentProcessor(StatefulProcessor):
    """Keeps the open moments of a series in order of time and merges them bottom-up.

    State holds at most ``buffer`` segments: when it is full, the search runs
    and every segment but the last ``hold`` is emitted as closed.  Rows arrive
    as initial segments (t_start, t_end, n, sxx), each once.  After each batch
    the open segments, searched, follow as not closed, under a version that
    rises: the result at any time is the closed ones and the open ones of the
    latest version (``settled``), so nothing waits for a flush.
    """

    def __init__(self, cfg: NetsegConfig, buffer: int = 64, hold: int = 8):
        self.cfg, self.buffer, self.hold = cfg, buffer, hold

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.open = handle.getListState("open", "t_start long, t_end long, n long, sxx array<double>")
        self.version = handle.getValueState("version", "version long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        have = [tuple(r) for r in self.open.get()] if self.open.exists() else []
        version = (self.version.get()[0] if self.version.exists() else 0) + 1
        for pdf in rows:
            have += list(zip(pdf["t_start"].tolist(), pdf["t_end"].tolist(), pdf["n"].tolist(), [list(v) for v in pdf["sxx"]]))
        have.sort(key=lambda r: r[0])
        closed = []
        while len(have) > self.buffer:
            merged = merged_segments(have[: self.buffer], self.cfg)
            stay = min(self.hold, len(merged) - 1) if len(merged) > 1 else 1
            closed += merged[: len(merged) - stay]
            rest = have[self.buffer :]
            have = merged[len(merged) - stay :] + rest
        self.open.clear()
        self.open.put(have)
        self.version.update((version,))
        out = [(key[0], *r, True, version) for r in closed] + [(key[0], *r, False, version) for r in merged_segments(have, self.cfg)]
        yield pd.DataFrame(out, columns=["series_id", "t_start", "t_end", "n", "sxx", "closed", "version"])

    def close(self) -> None:
        pass


def settled(emitted: DataFrame) -> DataFrame:
    """The segments of each series: all closed ones, and the open ones of its latest version."""
    latest = emitted.groupBy("series_id").agg(F.max("version").alias("latest"))
    return emitted.join(latest, "series_id").where(F.col("closed") | (F.col("version") == F.col("latest"))).drop("latest", "version")


def merged_segments(rows: list[tuple], cfg: NetsegConfig) -> list[tuple]:
    """One search over segments in order of time."""
    n, sxx = np.array([r[2] for r in rows], dtype=np.float64), unpack(np.array([r[3] for r in rows]))
    first, _ = cuts.search(n, sxx, cfg)
    last = np.append(first[1:], len(rows)) - 1
    size, total = np.add.reduceat(n, first), np.add.reduceat(sxx, first, axis=0)
    return [(rows[a][0], rows[b][1], int(c), pack(s).tolist()) for a, b, c, s in zip(first, last, size, total)]


def online_segments(stream: DataFrame, cfg: NetsegConfig, buffer: int = 64, hold: int = 8) -> DataFrame:
    """Closed and open segments of a stream of initial segments (series_id, t_start, t_end, n, sxx); needs the RocksDB state store."""
    processor = SegmentProcessor(cfg, buffer, hold)
    return stream.groupBy("series_id").transformWithStateInPandas(processor, SEGMENTS, "Append", "None")
