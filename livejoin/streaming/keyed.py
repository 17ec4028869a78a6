"""Keyed fast path: q-hierarchical queries with a common key, whose whole state for a key lives in one task."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

OUT = "key long, r_value long, s_value long, w long"


class BinaryJoin(StatefulProcessor):
    """r(key, value) joined with s(key, value): keeps both sides' weights by value and emits, for every batch
    of one key, the change of the answer."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.sides = {name: handle.getMapState(name, "value long", "w long") for name in ("r", "s")}

    def _all(self, name: str) -> dict[int, int]:
        return {k[0]: v[0] for k, v in self.sides[name].iterator()}

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:
        changes: dict[str, dict[int, int]] = {"r": {}, "s": {}}
        for frame in rows:
            for rel, op, value in zip(frame["rel"], frame["op"], frame["value"], strict=True):
                side = changes[rel]
                side[int(value)] = side.get(int(value), 0) + int(op)
        old_s, new_r = self._all("s"), self._all("r")
        for value, w in changes["r"].items():
            new_r[value] = new_r.get(value, 0) + w
        out: dict[tuple[int, int], int] = {}
        for left, right in ((changes["r"], old_s), (new_r, changes["s"])):
            for a, v in left.items():
                for b, w in right.items():
                    out[a, b] = out.get((a, b), 0) + v * w
        for name, side in changes.items():
            for value, w in side.items():
                has = self.sides[name].getValue((value,))[0] if self.sides[name].containsKey((value,)) else 0
                if has + w:
                    self.sides[name].updateValue((value,), (has + w,))
                elif has:
                    self.sides[name].removeKey((value,))
        rows_out = [(key[0], a, b, w) for (a, b), w in out.items() if w]
        yield pd.DataFrame(rows_out, columns=["key", "r_value", "s_value", "w"]).astype("int64")

    def close(self) -> None:
        pass


def binary_join_stream(updates: DataFrame) -> DataFrame:
    """Changes of r join s from a stream of (seq, rel, op, key, value)."""
    return updates.groupBy("key").transformWithStateInPandas(statefulProcessor=BinaryJoin(), outputStructType=OUT, outputMode="Append", timeMode="None")


def start_memory(stream: DataFrame, name: str, checkpoint: str):
    return stream.writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
