"""Joins and windows over streams; each gives what its batch form gives on the same rows."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions import pieces as P
from ..operators.candidates import keyed_items, under_first_key
from ..operators.components import checkpoint_folder
from ..operators.spec import JoinSpec
from ..operators.triangle import bounded_edit

LATE = "10 minutes"
#: Event time of the row that ends a stream: the watermark behind it is later than any window of real events.
END = "9999-01-01 00:00:00"


def event_stream(spark: SparkSession, sf_dir: str, watermark: str = LATE, ended: bool = False) -> DataFrame:
    """``events`` as a file stream with an event-time watermark; stored times without zone are taken as UTC.

    ``ended`` adds a row at ``END``, from a stream of its own: all files are read in one batch, and the batch after it finds every window
    of the events closed, so appended output is complete. The row's own window stays open and is never returned."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    # as a pattern: a plain path to a single file would be taken for the base folder of partitions, which must be a directory
    rows = spark.readStream.schema(schema).parquet(f"{sf_dir}/{{events}}.parquet")
    if ended:
        path = f"{checkpoint_folder(spark)}/end-{uuid.uuid4().hex}"
        last = [F.lit(END if f.name == "ts" else None).cast(f.dataType).alias(f.name) for f in schema]
        spark.range(1).select(*last).write.parquet(path)
        rows = rows.unionByName(spark.readStream.schema(schema).parquet(path))
    return rows.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)


def run_available(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there now and return its rows, written as Parquet through exactly-once file output.

    Complete and update modes go through a table in memory, as they rewrite rows."""
    base = f"{checkpoint_folder(stream.sparkSession)}/{name}"
    writer = stream.writeStream.trigger(availableNow=True).outputMode(mode).option("checkpointLocation", f"{base}-state")
    if mode == "append":
        query = writer.format("parquet").option("path", f"{base}-out").start()
    else:
        query = writer.format("memory").queryName(name.replace("-", "_")).start()
    query.awaitTermination()
    if mode == "append":
        return stream.sparkSession.read.schema(stream.schema).parquet(f"{base}-out")
    return stream.sparkSession.table(name.replace("-", "_"))


def counts_by_window(events: DataFrame, kind: str) -> DataFrame:
    """Events of each type in hourly, sliding (an hour every half hour) or session (gap of 10 minutes, by user) windows."""
    if kind == "session":
        return events.groupBy(F.session_window("ts", "10 minutes").alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("begin"), F.col("w.end").alias("end"), "n")
    window = F.window("ts", "1 hour", "30 minutes" if kind == "sliding" else "1 hour")
    return events.groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n")).select("event_type", F.col("w.start").alias("begin"), "n")


def match_against_index(arriving: DataFrame, indexed: DataFrame, d: int) -> DataFrame:
    """Arriving items (id, item) with the indexed ones within ``d`` edits: the index is keyed once, each arriving item meets it by its windows."""
    spec = JoinSpec("edit", d=d)
    cut = lambda c: P.edit_windows(c, d)
    new = keyed_items(arriving, spec, cut).select("key", *[F.col(c).alias(f"{c}_a") for c in ("id", "size", "item")])
    old = keyed_items(indexed, spec, cut).select("key", *[F.col(c).alias(f"{c}_b") for c in ("id", "size", "item")])
    met = new.join(old, "key").filter(spec.size_filter("size_a", "size_b") & spec.matches("item_a", "item_b"))
    return spec.result(met.filter(under_first_key(cut, "item_a", "item_b")))


def close_events(left: DataFrame, right: DataFrame, key: str, within: str = "1 hour") -> DataFrame:
    """Pairs of events with equal ``key`` whose times lie within an interval, from two streams with watermarks."""
    a = left.select(F.col("event_id").alias("id_a"), F.col(key).alias("k_a"), F.col("ts").alias("ts_a"))
    b = right.select(F.col("event_id").alias("id_b"), F.col(key).alias("k_b"), F.col("ts").alias("ts_b"))
    near = F.expr(f"k_a = k_b AND ts_b >= ts_a AND ts_b <= ts_a + INTERVAL {within}")
    return a.join(b, near).filter("id_a <> id_b").select("id_a", "id_b")


def first_of_each(events: DataFrame, columns: list[str]) -> DataFrame:
    """Rows without repeats in ``columns`` within the watermark's delay; state of older ones is dropped."""
    return events.dropDuplicatesWithinWatermark(columns)


def with_block(events: DataFrame, width: int) -> DataFrame:
    """Events with the block of ``width`` elements that their value k lies in."""
    k = F.get_json_object("props", "$.k").cast("int")
    return events.withColumn("block", ((k - F.pmod(k, F.lit(width))) / width).cast("int"))


def incremental_piece_join(arriving: DataFrame, d: int, keep: str = LATE) -> DataFrame:
    """Pairs of arriving items (id string, item string, ts with a watermark) within ``d`` edits and ``keep`` of each other in time:
    (id_a, id_b, edits, late).

    The index lives in state, by piece: an item meets those that came before it under the same window, is compared, and joins
    them. A pair counts under the least key of both. Items older than the watermark by ``keep`` leave the index, and a piece
    without items has no state, so state is bounded by what arrives within that time. What arrives behind the watermark is not
    joined: it is returned with late = true and itself as id_a, for counting. Null ids and items match nothing.
    """
    millis = int(pd.Timedelta(keep).total_seconds() * 1000)
    keyed = (
        arriving.filter("id IS NOT NULL AND item IS NOT NULL").withColumn("keys", F.array_sort(P.piece_keys(P.edit_windows("item", d))))
        .select(F.explode("keys").alias("key"), "id", "item", "keys", "ts")
    )

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        watermark = state.getCurrentWatermarkMs()
        ids, items, keys, times = map(list, state.get) if state.exists else ([], [], [], [])
        live = [n for n, t in enumerate(times) if t >= watermark - millis]
        ids, items, keys, times = ([x[n] for n in live] for x in (ids, items, keys, times))
        found = []
        for frame in frames:
            for own, item, own_keys, ts in zip(frame["id"], frame["item"], frame["keys"], frame["ts"], strict=True):
                at, mine = int(ts.timestamp() * 1000), set(map(int, own_keys))
                if at < watermark:
                    found += [(own, None, None, True)] if key[0] == min(mine) else []
                    continue
                for other, text, theirs, then in zip(ids, items, keys, times, strict=True):
                    if other != own and abs(at - then) <= millis and key[0] == min(mine.intersection(theirs)) and (e := bounded_edit(item, text, d)) >= 0:
                        found.append((min(own, other), max(own, other), e, False))
                ids.append(own)
                items.append(item)
                keys.append(sorted(mine))
                times.append(at)
        if ids:
            state.update((ids, items, keys, times))
            state.setTimeoutTimestamp(max(max(times) + millis, watermark + 1))
        elif state.exists:
            state.remove()
        yield pd.DataFrame(found, columns=["id_a", "id_b", "edits", "late"]).astype({"edits": "Int64"})

    kept = "ids array<string>, items array<string>, keys array<array<bigint>>, times array<bigint>"
    return keyed.groupBy("key").applyInPandasWithState(update, "id_a string, id_b string, edits long, late boolean", kept, "append", GroupStateTimeout.EventTimeTimeout)
