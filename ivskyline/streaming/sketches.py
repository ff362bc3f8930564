"""The on-the-fly statistics as a stateful stream: each series keeps a ring of its latest w values and the sketch of its maxima.

No step needs another series, so the state is keyed by series and scales with their number.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

STATE = "t long, ring array<bigint>, times array<bigint>, values array<bigint>"
OUT = "series_id long, t long, s_max long, s_min long, pairs int"


def window_statistics(observations: DataFrame, w: int) -> DataFrame:
    """(series_id, t, s_max, s_min, pairs) for each observation (series_id, t, v) that fills or continues a window of w timestamps.

    A timestamp at or before the last one seen is late and left out; timestamps skipped count as 0, so series stay in step.
    """

    def update(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last, ring, times, values = state.get if state.exists else (None, [], [], [])
        ring, times, values = list(ring), list(times), list(values)
        rows = pd.concat(list(frames)).sort_values("t")
        out = []
        for t, v in zip(rows["t"].tolist(), rows["v"].tolist(), strict=True):
            if last is not None and t <= last:
                continue
            for now in range(t if last is None else last + 1, t + 1):
                value = v if now == t else 0
                while values and values[-1] <= value:
                    times.pop()
                    values.pop()
                times.append(now)
                values.append(value)
                if times[0] <= now - w:
                    times.pop(0)
                    values.pop(0)
                ring = [*ring[-w + 1 :], value] if w > 1 else [value]
            last = t
            if len(ring) == w:
                out.append((key[0], t, values[0], min(ring), len(values)))
        if last is not None:
            state.update((last, ring, times, values))
        yield pd.DataFrame(out, columns=["series_id", "t", "s_max", "s_min", "pairs"])

    return observations.groupBy("series_id").applyInPandasWithState(update, OUT, STATE, "append", GroupStateTimeout.NoTimeout)
