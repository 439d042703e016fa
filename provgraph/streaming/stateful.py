"""Stitching with a state of its own: every half is kept until its processor is quiet, then those without their other
side are told. Needs the RocksDB state store (``spark.sql.streaming.stateStore.providerClass``)."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

OUT = "proc string, src string, dst string"


class Stitcher(StatefulProcessor):
    """Emits each pair of a read and a write once, when the later of them comes, and what stayed alone ``quiet_ms``
    after the watermark of the last half."""

    def __init__(self, quiet_ms: int):
        self.quiet_ms = quiet_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.seen = handle.getMapState("seen", "access string, asset string", "matched boolean")

    def _others(self, access: str) -> list[str]:
        return [asset for kind, asset in self.seen.keys() if kind != access]

    def handleInputRows(self, key, rows, timerValues) -> Iterator:
        import pandas as pd

        out = []
        for batch in rows:
            for access, asset in zip(batch.access, batch.asset, strict=True):
                if self.seen.containsKey((access, asset)):
                    continue
                others = self._others(access)
                self.seen.updateValue((access, asset), (bool(others),))
                for other in others:
                    self.seen.updateValue(("write" if access == "read" else "read", other), (True,))
                    out.append((key[0], asset, other) if access == "read" else (key[0], other, asset))
        for timer in self.handle.listTimers():
            self.handle.deleteTimer(timer)
        self.handle.registerTimer(timerValues.getCurrentWatermarkInMs() + self.quiet_ms)
        yield pd.DataFrame(out, columns=["proc", "src", "dst"], dtype=object)

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator:
        import pandas as pd

        alone = [(access, asset) for (access, asset), (matched,) in self.seen.iterator() if not matched]
        self.seen.clear()
        yield pd.DataFrame([(key[0], a if kind == "read" else None, a if kind == "write" else None) for kind, a in alone], columns=["proc", "src", "dst"], dtype=object)

    def close(self) -> None:
        pass


def stitch_stateful(halves: DataFrame, delay: str = "1 day", quiet_ms: int = 86_400_000) -> DataFrame:
    """proc, src, dst of a stream of halves (proc, asset, access, ts); one side is null where the other never came."""
    keyed = halves.withWatermark("ts", delay).select("proc", "asset", "access", "ts").groupBy("proc")
    return keyed.transformWithStateInPandas(statefulProcessor=Stitcher(quiet_ms), outputStructType=OUT, outputMode="Append", timeMode="EventTime")
