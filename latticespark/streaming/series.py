"""Windows over a stream (or table) of timed spins, and labels kept up to date as bonds arrive."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticespark.operators.components import components


def windowed(events: DataFrame, width: str, slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """(start, n, spins) per window of event time; a row later than ``late`` behind the newest one is dropped from a stream."""
    timed = events.select(F.col("ts").cast("timestamp").alias("ts"), F.when(F.col("value") >= 35, 1).otherwise(-1).alias("spin"))
    kept = timed.withWatermark("ts", late) if events.isStreaming else timed
    by = F.window("ts", width, slide) if slide else F.window("ts", width)
    return kept.groupBy(by.alias("w")).agg(F.count("*").alias("n"), F.sum("spin").alias("spins")).select("w.start", "n", "spins")


def merge_labels(known: DataFrame | None, bonds: DataFrame, a: str, b: str) -> DataFrame:
    """(id, component) after new bonds: the known labels act as one bond per vertex; use it in ``foreachBatch``."""
    new = bonds.select(F.col(a).alias("x"), F.col(b).alias("y"))
    return components(new if known is None else new.union(known.select("id", "component")), "x", "y")


def sessions(events: DataFrame, gap: str, late: str = "2 hours") -> DataFrame:
    """(user_id, start, n, spins) per run of a user's events that follow each other within ``gap``."""
    timed = events.select("user_id", F.col("ts").cast("timestamp").alias("ts"), F.when(F.col("value") >= 35, 1).otherwise(-1).alias("spin"))
    kept = timed.withWatermark("ts", late) if events.isStreaming else timed
    held = kept.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"), F.sum("spin").alias("spins"))
    return held.select("user_id", "w.start", "n", "spins")


def distinct_measurements(series: DataFrame, late: str = "2 hours") -> DataFrame:
    """One row per (run_id, sweep) of a stream of measurements ``ts``; repeats within the watermark are dropped."""
    return series.withWatermark("ts", late).dropDuplicatesWithinWatermark(["run_id", "sweep"])


def with_presets(series: DataFrame, presets: DataFrame) -> DataFrame:
    """A stream of measurements beside the static row of its run: couplings, extents, exact values."""
    return series.join(presets, "run_id", "left")


def running_moments(series: DataFrame) -> DataFrame:
    """(run_id, n, mean_e, var_e) after each batch, from state kept per run: count and sums of a stream of integer energies."""
    import pandas as pd

    def update(key: tuple, parts, state):
        n, s, q = state.get if state.exists else (0, 0, 0)
        for part in parts:
            e = [int(x) for x in part["energy"]]
            n, s, q = n + len(e), s + sum(e), q + sum(x * x for x in e)
        state.update((n, s, q))
        yield pd.DataFrame([(key[0], n, s / n, q / n - (s / n) ** 2)], columns=["run_id", "n", "mean_e", "var_e"])

    return series.groupBy("run_id").applyInPandasWithState(update, "run_id string, n long, mean_e double, var_e double", "n long, s long, q long", "update", "NoTimeout")
