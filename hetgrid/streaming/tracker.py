"""A stateful tracker of owner loads that says when to repartition."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout


def load_tracker(events: DataFrame, processors: int, tolerance: float) -> DataFrame:
    """``events`` has ``(grid, owner, w)``; for each batch of a grid ``(grid, total, max_load, imbalance, repartition)``.

    The state is one sum for each processor, so it does not grow with the stream.
    """

    def track(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held = list(state.get[0]) if state.exists else [0] * processors
        for batch in batches:
            for owner, w in batch.groupby("owner")["w"].sum().items():
                held[int(owner)] += int(w)
        state.update((held,))
        total, most = sum(held), max(held)
        imbalance = most * processors / total - 1 if total else 0.0
        yield pd.DataFrame({"grid": [key[0]], "total": [total], "max_load": [most], "imbalance": [imbalance], "repartition": [imbalance > tolerance]})

    return events.groupBy("grid").applyInPandasWithState(
        track, "grid int, total long, max_load long, imbalance double, repartition boolean", "held array<long>", "append", GroupStateTimeout.NoTimeout
    )
