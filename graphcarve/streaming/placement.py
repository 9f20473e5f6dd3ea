"""Placing vertices as they arrive."""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from graphcarve.baselines.streaming import place

#: State: parts of the vertices placed so far, as two parallel lists, and the sizes of the parts.
STATE = "ids array<long>, parts array<int>, sizes array<long>"
OUT = "id long, part int"


def place_stream(arrivals: DataFrame, k: int, cap: float, shard: str = "shard") -> DataFrame:
    """(id, part) for rows (shard, id, neighbours array<long>). Each shard places its own vertices with its own share of the cap, so shards run in parallel and none holds the whole graph;
    one shard gives the serial method."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        ids, parts, sizes = state.get if state.exists else ([], [], [0] * k)
        placed: dict[Any, int] = dict(zip(ids, parts, strict=True))
        sizes, fresh = list(sizes), []
        for frame in frames:
            for r in frame.sort_values("id").itertuples():
                if r.id in placed:
                    continue
                p = place(list(r.neighbours), placed, sizes, cap)
                placed[r.id] = p
                sizes[p] += 1
                fresh.append((r.id, p))
        state.update((list(placed), list(placed.values()), sizes))
        yield pd.DataFrame(fresh, columns=["id", "part"]).astype({"id": "int64", "part": "int32"})

    return arrivals.groupBy(shard).applyInPandasWithState(step, OUT, STATE, "append", GroupStateTimeout.NoTimeout)
