"""Versions that arrive over time: changes by a stateful operator, segments by micro-batch, windows of change.

Reordering by size needs final sizes, so segments are kept as changes in plain order; an index is
built from the merged segments. A version that arrives after a later one of its document cannot be
put into the stream of changes any more; it comes out as a late row, for a repair from the versions.
"""

from __future__ import annotations

import json
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

CHANGE = "doc_id bigint, ver int, term string, kind string"


def _advance(key: tuple, frames: Iterator, state: GroupState) -> Iterator:
    """One document's new versions against what stood in its last one."""
    import pandas as pd

    last, present, seen = 0, set(), set()
    if state.exists:
        last, held = state.get
        present, seen = (set(x) for x in json.loads(held))
    rows = sorted(((int(v), t) for pdf in frames for v, t in zip(pdf["ver"], pdf["terms"], strict=True)), key=lambda x: x[0])
    out = []
    for ver, terms in rows:
        if ver <= last:
            out.append((key[0], ver, None, "late"))
            continue
        now = set(terms)
        out += [(key[0], ver, t, "again" if t in seen else "first") for t in now - present]
        out += [(key[0], ver, t, "gone") for t in present - now]
        last, present = ver, now
        seen |= now
    state.update((last, json.dumps([sorted(present), sorted(seen)])))
    yield pd.DataFrame(out, columns=["doc_id", "ver", "term", "kind"])


def stream_changes(versions: DataFrame) -> DataFrame:
    """A stream of (doc_id, ver, terms) -> a stream of changes; rows of kind late have no term."""
    grouped = versions.select("doc_id", "ver", "terms").groupBy("doc_id")
    return grouped.applyInPandasWithState(_advance, CHANGE, "last int, held string", "append", GroupStateTimeout.NoTimeout)


def once_each(versions: DataFrame, delay: str = "1 day") -> DataFrame:
    """Repeated deliveries of a version (doc_id, ver) go, within the delay of vtime."""
    return versions.withWatermark("vtime", delay).dropDuplicatesWithinWatermark(["doc_id", "ver"])


def segment_writer(path: str) -> Callable[[DataFrame, int], None]:
    """For foreachBatch: a micro-batch's changes as one segment; a batch that runs again replaces its own segment."""

    def write(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/segment={epoch}")

    return write


def read_segments(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """(changes, late versions) of all segments."""
    rows = spark.read.schema(CHANGE).option("basePath", path).parquet(path)
    return rows.where("kind <> 'late'").select("doc_id", "ver", "term", "kind"), rows.where("kind = 'late'").select("doc_id", "ver")


def event_windows(events: DataFrame, length: str = "1 day", slide: str | None = None, delay: str = "1 day") -> DataFrame:
    """A stream of events (ts) -> counts per window and kind, once the watermark has passed a window."""
    stamped = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return stamped.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.unix_timestamp("w.start").alias("start"), "event_type", "n")


def event_session_windows(events: DataFrame, gap: str = "6 hours", delay: str = "1 day") -> DataFrame:
    stamped = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)
    return stamped.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.unix_timestamp("w.start").alias("start"), "n")


def run_to_segments(versions: DataFrame, path: str, checkpoint: str) -> None:
    """Take all that a stream of versions has by now into segments."""
    running = stream_changes(versions).writeStream.foreachBatch(segment_writer(path)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    running.awaitTermination()


def run_to_table(stream: DataFrame, path: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Take all that a stream has by now into Parquet, and read it."""
    running = stream.writeStream.outputMode(mode).format("parquet").option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    running.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(path)


def replay(versions: DataFrame, path: str, parts: int = 3) -> DataFrame:
    """Write versions in portions of rising version numbers, and read them as a stream, a portion at a time."""
    cols = ["doc_id", F.col("ver").cast("int").alias("ver"), "terms"]
    top = versions.agg(F.max("ver")).first()[0] or 1
    for i in range(parts):
        low, high = top * i // parts, top * (i + 1) // parts
        versions.where((F.col("ver") > low) & (F.col("ver") <= high)).select(*cols).coalesce(1).write.mode("overwrite").parquet(f"{path}/{i:04d}")
    return versions.sparkSession.readStream.schema("doc_id bigint, ver int, terms array<string>").option("maxFilesPerTrigger", 1).parquet(f"{path}/*")
