"""Uncertain objects from streams: readings of a sensor in a time window are an object's instances.

Windows close by the watermark; an object must not gain instances after it is scored, so scores are
computed on closed windows only, each micro-batch being a snapshot.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..functions.geometry import cols, dominates
from ..operators.exact import select_topk
from ..operators.sketch import position



def _keyed(events: DataFrame, key: str, attrs: list[Column], time: str) -> DataFrame:
    d = len(attrs)
    named = [a.cast("double").alias(n) for a, n in zip(attrs, cols("a", d))]
    return events.select(F.col(time).cast("timestamp").alias("ts"), F.col(key).alias("key"), *named)


def windowed(events: DataFrame, key: str, attrs: list[Column], window: str, slide: str | None = None, session: bool = False, time: str = "ts", late: str = "1 hour") -> DataFrame:
    """key, window_start, window_end, readings, n: one row per sensor and closed window. The same
    plan serves batch and streaming input; ``late`` is the watermark."""
    rows = _keyed(events, key, attrs, time)
    if rows.isStreaming:
        rows = rows.withWatermark("ts", late)
    by = F.session_window("ts", window) if session else F.window("ts", window, slide or window)
    g = rows.groupBy("key", by.alias("w")).agg(F.sort_array(F.collect_list(F.struct(*cols("a", len(attrs))))).alias("readings"), F.count("*").alias("n"))
    return g.select("key", F.col("w.start").alias("window_start"), F.col("w.end").alias("window_end"), "readings", "n")


def counts(events: DataFrame, key: str, window: str, slide: str | None = None, session: bool = False, time: str = "ts", late: str = "1 hour") -> DataFrame:
    """key, window_start, window_end, n, mass of the same windows, without holding their readings."""
    rows = events.select(F.col(time).cast("timestamp").alias("ts"), F.col(key).alias("key"))
    if rows.isStreaming:
        rows = rows.withWatermark("ts", late)
    by = F.session_window("ts", window) if session else F.window("ts", window, slide or window)
    return rows.groupBy("key", by.alias("w")).agg(F.count("*").alias("n")).select("key", F.col("w.start").alias("window_start"), F.col("w.end").alias("window_end"), "n")


def as_instances(objects: DataFrame, d: int) -> DataFrame:
    """Instances (window_start, object_id, inst_no, a1..ad, p) of windowed objects."""
    x = objects.select("window_start", F.col("key").alias("object_id"), "n", F.posexplode("readings").alias("i", "r"))
    return x.select("window_start", "object_id", (F.col("i") + 1).alias("inst_no"), *[F.col(f"r.a{i}").alias(f"a{i}") for i in range(1, d + 1)], (1 / F.col("n")).alias("p"))


def score_window(instances: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """Top k of every window: the window takes the place of a query's identifier in the joins."""
    d = sum(c[:1] == "q" and c[1:].isdigit() for c in queries.columns)
    y = instances.join(F.broadcast(queries), how="cross").select("window_start", "query_id", "object_id", "inst_no", "p", *[F.abs(F.col(f"a{i}") - F.col(f"q{i}")).alias(f"y{i}") for i in range(1, d + 1)])
    z = y.select(F.col("window_start").alias("ws"), F.col("query_id").alias("qs"), F.col("object_id").alias("other"), F.col("p").alias("p_s"), *[F.col(f"y{i}").alias(f"z{i}") for i in range(1, d + 1)])
    hit = (F.col("window_start") == F.col("ws")) & (F.col("query_id") == F.col("qs")) & (F.col("object_id") != F.col("other")) & dominates([F.col(c) for c in cols("y", d)], [F.col(c) for c in cols("z", d)])
    s = y.join(z, hit).groupBy("window_start", "query_id", "object_id").agg(F.sum(F.col("p") * F.col("p_s")).alias("s"))
    every = instances.select("window_start", "object_id").distinct().join(F.broadcast(queries.select("query_id")), how="cross")
    scored = every.join(s, ["window_start", "query_id", "object_id"], "left").select(F.struct("window_start", "query_id").alias("query_id"), "object_id", F.coalesce("s", F.lit(0.0)).alias("score"))
    top = select_topk(scored, k)
    return top.select("query_id.window_start", F.col("query_id.query_id").alias("query_id"), "rank", "object_id", "score")


def continuous(objects: DataFrame, queries: DataFrame, k: int, d: int, sink: Callable[[DataFrame, int], None]):
    """A streaming writer that ranks every closed window in ``foreachBatch`` and hands it to ``sink``."""

    def each(batch: DataFrame, epoch: int) -> None:
        sink(score_window(as_instances(batch, d), queries, k), epoch)

    return objects.writeStream.outputMode("append").foreachBatch(each)


def deduplicated(events: DataFrame, key: str = "event_id", time: str = "ts", late: str = "1 hour") -> DataFrame:
    """Replayed events once, with state bounded by the watermark."""
    rows = events.withColumn(time, F.col(time).cast("timestamp"))
    return rows.withWatermark(time, late).dropDuplicatesWithinWatermark([key]) if rows.isStreaming else rows.dropDuplicates([key])


def sketch_stream(keyed: DataFrame, cells: int = 20) -> DataFrame:
    """Incremental sketch sums (dim, bin, cell) of rows (key, dim, bin, p): additive, update mode."""
    cell = position(F.col("key"), F.lit(0), cells)
    return keyed.groupBy("dim", "bin", cell.alias("cell")).agg(F.coalesce(F.sum(F.when(F.col("p") < 1, F.log1p(-F.col("p")))), F.lit(0.0)).alias("log_survive"), F.count_if(F.col("p") >= 1).alias("n_certain"))


def last_readings(events: DataFrame, m: int = 4) -> DataFrame:
    """key, inst_no, a1, p: the last ``m`` readings of each key as its instances, by arbitrary state, sent
    anew whenever the key has new readings."""

    class LastReadings(StatefulProcessor):  # local, so that it travels by value to every worker
        def init(self, handle: StatefulProcessorHandle) -> None:
            self.held = handle.getListState("held", "ts timestamp, value double")

        def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
            old = [tuple(r) for r in self.held.get()] if self.held.exists() else []
            new = [(t, float(v)) for part in rows for t, v in zip(part["ts"], part["value"])]
            last = sorted(old + new)[-m:]
            self.held.put(last)
            yield pd.DataFrame({"key": [key[0]] * len(last), "inst_no": range(1, len(last) + 1), "a1": [v for _, v in last], "p": [1.0 / len(last)] * len(last)})

        def close(self) -> None:
            pass

    return events.groupBy("key").transformWithStateInPandas(LastReadings(), "key long, inst_no int, a1 double, p double", "Update", "None")
