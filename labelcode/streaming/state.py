"""Operators with state of their own: a label graph that grows with the stream, and an alarm on rising label drift."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout


def new_pairs(labels: DataFrame, watermark: str = "2 hours", keep_hours: int = 48) -> DataFrame:
    """(src, dst): a row each time two labels first meet in an example; their counts are the label graph's weights.

    ``labels`` is a stream (ex_id, label_id, ts). The state of an example is its label set; it goes ``keep_hours`` of event
    time after the example's last row. A label that repeats adds nothing, in whatever batch it comes.
    """

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        held = set(state.get[0]) if state.exists else set()
        pairs, last = [], 0
        for pdf in batches:
            last = max(last, int(pdf["ts"].max().timestamp() * 1000))
            for label in sorted(set(pdf["label_id"].tolist()) - held):
                pairs += [(min(label, other), max(label, other)) for other in held]
                held.add(label)
        state.update((sorted(held),))
        state.setTimeoutTimestamp(max(last, state.getCurrentWatermarkMs()) + keep_hours * 3_600_000)
        yield pd.DataFrame(pairs, columns=["src", "dst"]).astype("int32")

    grouped = labels.withWatermark("ts", watermark).select("ex_id", "label_id", "ts").groupBy("ex_id")
    return grouped.applyInPandasWithState(update, "src int, dst int", "labels array<int>", "append", GroupStateTimeout.EventTimeTimeout)


def drift_alarm(sets: DataFrame, factor: float = 2.0, least: int = 50, watermark: str = "2 hours") -> DataFrame:
    """(part, ts, n, rate, usual): a row for each batch in which the share of examples that meet several clusters is ``factor`` times the usual.

    ``sets`` is a stream (part, ts, several): one row an example, dealt into parts. The usual share of a part is that of all its
    rows before; nothing is said of a batch of fewer than ``least`` rows or before as many have come.
    """

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, several = state.get if state.exists else (0, 0)
        new = pd.concat(list(batches))
        own, met = len(new), int(new["several"].sum())
        if own >= least and n >= least:
            usual, rate = several / n, met / own
            if rate > factor * max(usual, 1 / n):
                yield pd.DataFrame({"part": [key[0]], "ts": [new["ts"].max()], "n": [own], "rate": [rate], "usual": [usual]})
        state.update((n + own, several + met))

    grouped = sets.withWatermark("ts", watermark).select("part", "ts", F.col("several").cast("int").alias("several")).groupBy("part")
    return grouped.applyInPandasWithState(update, "part int, ts timestamp, n long, rate double, usual double", "n long, several long", "append", GroupStateTimeout.NoTimeout)
