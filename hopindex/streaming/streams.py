"""Streams: queries against a fixed index, arcs that arrive late or twice, outcomes by window, successions by state."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopindex.operators import graphs, index, labels


def answer_stream(queries: DataFrame, idx: DataFrame) -> DataFrame:
    """(qid, s, t, reachable) plus whatever the stream of pairs carries, by joins with the index, which doesn't change."""
    with_s = queries.join(idx.select(F.col("id").alias("s"), "l_out"), "s", "left")
    both = with_s.join(idx.select(F.col("id").alias("t"), "l_in"), "t", "left")
    return both.withColumn("reachable", F.coalesce(F.arrays_overlap("l_out", "l_in"), F.lit(False))).drop("l_out", "l_in")


def fresh_arcs(arcs: DataFrame, time: str = "ts", late: str = "10 minutes") -> DataFrame:
    """Arcs (src, dst, ts) once each; those behind the watermark are dropped, and so state stays bounded."""
    return arcs.withWatermark(time, late).dropDuplicatesWithinWatermark(["src", "dst"])


def outcomes(answers: DataFrame, time: str = "ts", size: str = "10 minutes", slide: str | None = None, gap: str | None = None, late: str = "10 minutes") -> DataFrame:
    """(start, end, asked, reached) by tumbling windows, sliding ones, or (gap) sessions."""
    at = F.session_window(time, gap) if gap else F.window(time, size, slide) if slide else F.window(time, size)
    counts = answers.withWatermark(time, late).groupBy(at.alias("w")).agg(F.count(F.lit(1)).alias("asked"), F.sum(F.col("reachable").cast("long")).alias("reached"))
    return counts.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "asked", "reached")


def succession_arcs(events: DataFrame) -> DataFrame:
    """(src, dst) from each event (event_id, user_id, ts) to the next of its user, across micro-batches: the state is a
    user's last event. Within a batch events are put in order; a later batch is taken to be later."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        ids = ([state.get[0]] if state.exists else []) + rows["event_id"].tolist()
        state.update((int(ids[-1]),))
        yield pd.DataFrame({"src": ids[:-1], "dst": ids[1:]}).astype("int64")

    return events.groupBy("user_id").applyInPandasWithState(step, "src long, dst long", "last long", "append", "NoTimeout")


def rebuild(path: str, b: float = 2, k: float = 2) -> Callable[[DataFrame, int], None]:
    """For foreachBatch: the index of each micro-batch's arcs, built anew under its number. A batch that is run again
    writes the same."""

    def build(arcs: DataFrame, number: int) -> None:
        result = labels.batched_refine(graphs.from_edges(arcs), b=b, k=k)
        index.save(index.pack(result), f"{path}/{number}", {"method": "batched", "b": b, "k": k, "order": "degree_product"})

    return build
