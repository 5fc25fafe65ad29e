"""Share-nothing hosts: one keyed state per partition number runs the localised three-query chain as packets come.

A host counts packets per (epoch, source, destination). When the watermark passes an epoch's end, a timer closes
it, whether or not the host has seen a later packet: the source's largest count is its peak, and peaks of
neighbouring epochs are joined. Rows of closed epochs are late and dropped. Nothing crosses hosts, as the split
suits all three queries. State is one packed value for each open epoch, and the peaks of the newest closed ones.
"""

from __future__ import annotations

import io
import sys
from collections.abc import Iterator

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from keysplit.functions import splitter

OUT = "tb long, src long, max_now long, max_before long"
#: state of this kind needs the store that keeps it on disk
STORE = "spark.sql.streaming.stateStore.providerClass"
ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def _packed(df: pd.DataFrame) -> bytes:
    out = io.BytesIO()
    df.to_parquet(out, index=False)
    return out.getvalue()


def _unpacked(data: bytes) -> pd.DataFrame:
    return pd.read_parquet(io.BytesIO(data))


class ChainHost(StatefulProcessor):
    def __init__(self, length: int):
        self.length = length

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.open = handle.getMapState("open", "tb long", "data binary")
        self.peaks = handle.getMapState("peaks", "tb long", "data binary")

    def _end(self, tb: int) -> int:
        return (tb + 1) * self.length * 1000

    def handleInputRows(self, key: tuple, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        closed = timerValues.getCurrentWatermarkInMs()
        for f in rows:
            f = f.assign(tb=f["t"] // self.length)
            counts = f[(f["tb"] + 1) * self.length * 1000 > closed].groupby(["tb", "src", "dst"], as_index=False).size()
            for tb, new in counts.groupby("tb"):
                at = (int(tb),)
                if self.open.containsKey(at):
                    old = _unpacked(self.open.getValue(at)[0])
                    new = pd.concat([old, new]).groupby(["tb", "src", "dst"], as_index=False)["size"].sum()
                else:
                    self.handle.registerTimer(self._end(at[0]))
                self.open.updateValue(at, (_packed(new),))
        yield from ()

    def handleExpiredTimer(self, key: tuple, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        tb = expiredTimerInfo.getExpiryTimeInMs() // 1000 // self.length - 1
        counts = _unpacked(self.open.getValue((tb,))[0])
        peak = counts.groupby("src", as_index=False)["size"].max().rename(columns={"size": "max"})
        self.open.removeKey((tb,))
        self.peaks.updateValue((tb,), (_packed(peak),))
        for now in (tb, tb + 1):  # the later of two neighbours to close joins them, in whatever order timers come
            if self.peaks.containsKey((now,)) and self.peaks.containsKey((now - 1,)):
                both = _unpacked(self.peaks.getValue((now,))[0]).merge(_unpacked(self.peaks.getValue((now - 1,))[0]), on="src", suffixes=("_now", "_before"))
                yield both.assign(tb=now)[["tb", "src", "max_now", "max_before"]]
        # one day of peaks is enough, unless a batch closes several epochs
        for (old,) in [k for k in self.peaks.keys() if self._end(k[0] + 2) < timerValues.getCurrentWatermarkInMs() and not self.open.containsKey((k[0] + 1,))]:
            self.peaks.removeKey((old,))

    def close(self) -> None:
        pass


def chain(packets: DataFrame, keys: frozenset, m: int, length: int) -> DataFrame:
    """Pair counts, peaks and successive peaks of a stream of packets with a watermark on ``ts``, on m hosts that share nothing."""
    # the state's classes go by value: the process on the driver that reads them first has no package path
    cloudpickle.register_pickle_by_value(sys.modules[__name__])
    split = splitter.assign_pid(packets.select("ts", "t", "src", "dst"), keys, m).withColumn("dst", F.col("dst").cast("string"))
    return split.groupBy(splitter.PID).transformWithStateInPandas(ChainHost(length), OUT, "Append", "EventTime")
