"""Operators on event streams ``(event_id, at, user_id, event_type, value)``: windows, late rows, state, joins, duplicates."""

from __future__ import annotations

import json
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def tumbling(events: DataFrame, width: str = "1 day", slide: str | None = None) -> DataFrame:
    """``event_type, start, n`` by windows of event time."""
    window = F.window("at", width, slide) if slide else F.window("at", width)
    return events.groupBy("event_type", window.alias("w")).agg(F.count("*").alias("n")).select("event_type", F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "2 hours") -> DataFrame:
    """``user_id, start, n``: runs of a user's events with less than ``gap`` between them."""
    by_user = events.groupBy("user_id", F.session_window("at", gap).alias("w")).agg(F.count("*").alias("n"))
    return by_user.select("user_id", F.col("w.start").alias("start"), "n")


def closed_windows(events: DataFrame, width: str = "1 day", delay: str = "1 hour") -> DataFrame:
    """Windows that no row can join any more, each emitted once."""
    return tumbling(events.withWatermark("at", delay), width)


def first_of_user(events: DataFrame, delay: str = "60 days") -> DataFrame:
    """One row for each user within the delay; what is sent again is dropped."""
    return events.withWatermark("at", delay).dropDuplicatesWithinWatermark(["user_id"])


def purchases_after_views(events_a: DataFrame, events_b: DataFrame, within: str = "1 hour") -> DataFrame:
    """``purchase, view``: a user's purchases and the views at most ``within`` before; both sides forget rows behind the watermark."""
    p = events_a.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("pu"), F.col("at").alias("pt")).withWatermark("pt", within)
    v = events_b.where("event_type = 'view'").select(F.col("event_id").alias("view"), F.col("user_id").alias("vu"), F.col("at").alias("vt")).withWatermark("vt", within)
    return p.join(v, F.expr(f"pu = vu AND vt <= pt AND vt >= pt - INTERVAL {within}")).select("purchase", "view")


def bursts(events: DataFrame) -> DataFrame:
    """``event_type, n, peak_hour, n_bursts``: state for each type is its count by hour; a burst is an hour over mean + 2 spreads."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        hours = {int(h): n for h, n in json.loads(state.get[0]).items()} if state.exists else {}
        for batch in batches:
            for h, n in batch["hour"].value_counts().items():
                hours[int(h)] = hours.get(int(h), 0) + int(n)
        state.update((json.dumps(hours),))
        n = sum(hours.values())
        mean = n / len(hours)
        spread = (sum((x - mean) ** 2 for x in hours.values()) / len(hours)) ** 0.5
        peak = min(hours, key=lambda h: (-hours[h], h))
        yield pd.DataFrame({"event_type": [key[0]], "n": [n], "peak_hour": [peak], "n_bursts": [sum(x > mean + 2 * spread for x in hours.values())]})

    hourly = events.select("event_type", F.floor(F.unix_timestamp("at") / 3600).cast("long").alias("hour"))
    return hourly.groupBy("event_type").applyInPandasWithState(update, "event_type string, n long, peak_hour long, n_bursts long", "hours string", "update", "NoTimeout")


class LateCount:
    """Rows behind the watermark, counted batch by batch; for ``foreachBatch``. ``rows``: batch, n_rows, n_late."""

    def __init__(self, delay_seconds: int):
        self.delay, self.latest, self.rows = delay_seconds, None, {}

    def __call__(self, batch: DataFrame, number: int) -> None:
        at = F.unix_micros("at")
        late = F.lit(False) if self.latest is None else at < self.latest - self.delay * 1_000_000
        got = batch.agg(F.count("*").alias("n"), F.count_if(late).alias("late"), F.max(at).alias("latest")).first()
        self.rows[number] = (number, got["n"], got["late"])
        self.latest = max(x for x in (self.latest, got["latest"]) if x is not None) if got["n"] else self.latest
