"""Messages as documents: prefiltering and counting on streams."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.local import plans_without_index, roots
from ..operators.scan import read_nodes
from ..sources import event_documents

__all__ = [
    "EVENTS", "append_index", "index_stats", "late_rows", "messages", "open_elements", "prefilter_stream", "read_events", "run_to_end", "session_counts", "views_before_purchases",
    "window_counts",
]

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def read_events(spark: SparkSession, sf_dir: str, *, per_trigger: int = 1) -> DataFrame:
    """The event table as a stream of messages (doc_id, ts, body), user and value beside them."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return raw


def messages(events: DataFrame) -> DataFrame:
    return event_documents(events)


def prefilter_stream(docs: DataFrame, path: str, *, markup: str = "xml") -> DataFrame:
    """Messages that hold a candidate on any axis; each message is a document of its own, so no state is kept.

    Where positions cannot answer the path, every message stays.
    """
    plans = plans_without_index(path)
    names = docs.columns
    at = names.index("body")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bypass = any(p.bypass for p in plans)
        for batch in batches:
            keep = [bypass or bool(roots(read_nodes(b, markup=markup), plans)) for b in batch.column(at).to_pylist()]
            yield batch.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def window_counts(docs: DataFrame, width: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """(start, n): messages in each window."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return docs.withWatermark("ts", late).groupBy(w.alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def session_counts(events: DataFrame, gap: str = "1 day", late: str = "1 hour") -> DataFrame:
    """(user_id, start, n): runs of a user's events without a longer gap."""
    rows = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    grouped = rows.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"))
    return grouped.select("user_id", F.col("w.start").alias("start"), "n")


def append_index(path: str):
    """For foreachBatch: scans the batch's messages and appends their postings and statistics, a folder for each batch, so retries replace it."""
    from ..operators.index import build_postings, key_stats
    from ..operators.scan import scan_nodes

    def write(batch: DataFrame, batch_id: int) -> None:
        build_postings(scan_nodes(batch)).write.mode("overwrite").parquet(f"{path}/postings/batch={batch_id}")
        added = batch.sparkSession.read.parquet(f"{path}/postings/batch={batch_id}")
        key_stats(added).write.mode("overwrite").parquet(f"{path}/stats/batch={batch_id}")

    return write


def index_stats(spark: SparkSession, path: str) -> DataFrame:
    """Statistics of all that append_index() has written, merged; messages are documents of one batch each."""
    from ..operators.index import merged_stats

    return merged_stats(spark.read.parquet(f"{path}/stats").drop("batch"))


def views_before_purchases(events: DataFrame, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """(purchase_id, view_id): a user's views in the time before a purchase; a join of two streams, whose state ends with the watermark."""
    ts = F.col("ts").cast("timestamp")
    side = lambda kind, name: events.where(F.col("event_type") == kind).select(
        F.col("event_id").alias(f"{name}_id"), F.col("user_id").alias(f"{name}_user"), ts.alias(f"{name}_ts")
    ).withWatermark(f"{name}_ts", late)
    near = F.expr(f"purchase_user = view_user AND view_ts <= purchase_ts AND view_ts >= purchase_ts - INTERVAL {within}")
    return side("purchase", "purchase").join(side("view", "view"), near).select("purchase_id", "view_id")


def late_rows(query) -> int:
    """Rows that a query's stateful operators have dropped as they came behind the watermark."""
    return sum(int(s["numRowsDroppedByWatermark"]) for p in query.recentProgress for s in p["stateOperators"])


def run_to_end(stream: DataFrame, path: str, *, mode: str = "append", schema=None) -> DataFrame:
    """Runs a stream over what is there into files, and reads them."""
    spark = stream.sparkSession
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{path}/out")

    def keep(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/out")

    q = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/out")


def open_elements(chunks: DataFrame, *, idle_ms: int | None = None) -> DataFrame:
    """(doc_id, n_tags, max_depth, complete) of documents that arrive in pieces (doc_id, chunk_no, text, last).

    Keeps, for each open document, a tag count, the depth and the tail of a tag
    that a cut parted.  A document's state ends with its last piece or, with
    ``idle_ms``, after so long without one: then it is told as not complete.
    """
    import re

    tag = re.compile(r"<(/?)[A-Za-z_][^<>]*?(/?)>")

    def told(key, n, most, complete):
        return pd.DataFrame({"doc_id": [key[0]], "n_tags": [n], "max_depth": [most], "complete": [complete]})

    def step(key, frames, state):
        n, depth, most, tail = state.get if state.exists else (0, 0, 0, "")
        if state.hasTimedOut:
            state.remove()
            yield told(key, n, most, False)
            return
        done = False
        for frame in frames:
            for text, last in frame.sort_values("chunk_no")[["text", "last"]].itertuples(index=False):
                text = tail + text
                cut = text.rfind("<")
                tail = text[cut:] if cut >= 0 and ">" not in text[cut:] else ""
                for close, empty in tag.findall(text[: len(text) - len(tail)]):
                    n += 1
                    depth += -1 if close else 1
                    most = max(most, depth)
                    if empty:
                        n, depth = n + 1, depth - 1
                done |= bool(last)
        if done:
            state.remove()
            yield told(key, n, most, True)
        else:
            state.update((n, depth, most, tail))
            if idle_ms:
                state.setTimeoutDuration(idle_ms)

    return chunks.groupBy("doc_id").applyInPandasWithState(
        step, "doc_id bigint, n_tags bigint, max_depth bigint, complete boolean", "n bigint, depth bigint, most bigint, tail string", "append",
        "ProcessingTimeTimeout" if idle_ms else "NoTimeout",
    )
