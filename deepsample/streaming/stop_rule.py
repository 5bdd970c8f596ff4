"""The sampler's stop rule on a stream: take each key's events until the k-th hit or the n-th event, then emit its estimate."""

from __future__ import annotations

import sys
from collections.abc import Iterator

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

# Shipped with the task: executors need no copy of this package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])

OUTPUT = "key string, stop_rule string, l long, size long, estimate double, max_value double"
_STATE = "l long, size long, hit_sum double, rest_sum double, max_value double, done boolean"


class StopRule(StatefulProcessor):
    """State of a key: hits, events, their sums and the maximum; bounded whatever the stream brings."""

    def __init__(self, k: int, n: int, eta: float):
        self.k, self.n, self.eta = k, n, eta

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("run", _STATE)

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:
        l, size, hit_sum, rest_sum, top, done = self.state.get() if self.state.exists() else (0, 0, 0.0, 0.0, float("-inf"), False)  # noqa: E741
        values = pd.concat([frame[["ts", "event_id", "value"]] for frame in rows]).sort_values(["ts", "event_id"])["value"]
        for value in values if not done else ():
            size, top = size + 1, max(top, value)
            if value > self.eta:
                l, hit_sum = l + 1, hit_sum + value  # noqa: E741
            else:
                rest_sum += value
            if l == self.k or size == self.n:
                done = True
                yield pd.DataFrame([{"key": str(key[0]), "stop_rule": "hits" if l == self.k else "cap", "l": l, "size": size, "estimate": self.estimate(l, size, hit_sum, rest_sum), "max_value": top}])
                break
        self.state.update((l, size, float(hit_sum), float(rest_sum), float(top), done))

    def estimate(self, l: int, size: int, hit_sum: float, rest_sum: float) -> float:  # noqa: E741
        """The inverse-sampling mean if hits ended the run, else the plain mean."""
        if l < self.k or size in (1, l):
            return (hit_sum + rest_sum) / size
        share = (l - 1) / (size - 1)
        return share * hit_sum / l + (1 - share) * rest_sum / (size - l)

    def close(self) -> None:
        pass


def stop_rule(events: DataFrame, k: int, n: int, eta: float, key: str = "event_type") -> DataFrame:
    """One row for each key whose run has ended."""
    return events.groupBy(key).transformWithStateInPandas(StopRule(k, n, eta), OUTPUT, outputMode="Append", timeMode="None")
