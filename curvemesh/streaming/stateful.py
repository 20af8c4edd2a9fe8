"""A stateful operator: running load of each part, flagged when it passes a threshold."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def running_load(stream: DataFrame, threshold: int, part_size: int = 10) -> DataFrame:
    """``(part, load, over)`` after each batch, for parts of ``part_size`` users; state is one number a part."""

    def step(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        load = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((load,))
        yield pd.DataFrame({"part": [key[0]], "load": [load], "over": [load > threshold]})

    keyed = stream.select(F.floor(F.col("user_id") / part_size).alias("part"), "event_id")
    return keyed.groupBy("part").applyInPandasWithState(step, "part bigint, load bigint, over boolean", "load bigint", "update", "NoTimeout")
