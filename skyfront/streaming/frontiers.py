"""Frontiers over streams: zoned ingestion, windowed and running frontiers, and standing box queries."""

from __future__ import annotations

import pickle
import uuid
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from ..functions.prefs import bind, d_cols
from ..operators.local import frontier, schema_of
from ..operators.methods import by_group
from ..plans.space import Zones
from ..runtime import c, forget, make_folder, ship, use_shared_folder


def read_stream(spark: SparkSession, path: str) -> DataFrame:
    """A table's Parquet file or folder as a stream."""
    schema = spark.read.parquet(path).schema
    folder, _, name = path.rpartition("/")
    return spark.readStream.schema(schema).option("pathGlobFilter", name).parquet(folder)


def drain(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there and read the result back from files: no row of it passes the driver.

    A batch that runs again replaces what it wrote; in complete mode each batch replaces the one before.
    """
    spark, schema = stream.sparkSession, stream.schema
    use_shared_folder(spark)
    folder = f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/{name}-{uuid.uuid4().hex}"
    make_folder(spark, f"{folder}/data")

    def write(df: DataFrame, batch: int) -> None:
        df.write.mode("overwrite").parquet(f"{folder}/data/{'all' if mode == 'complete' else batch}")

    q = stream.writeStream.foreachBatch(write).queryName(name).outputMode(mode).option("checkpointLocation", f"{folder}/log").trigger(availableNow=True).start()
    q.awaitTermination()
    forget(spark, f"{folder}/log")  # the state with it
    return spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(f"{folder}/data")


def stream_zoned(stream: DataFrame, prefs: str, zones: Zones, out: str, checkpoint: str):
    """Append each micro-batch to the zoned layout. A batch that runs again replaces what it wrote."""

    def write(df: DataFrame, batch: int) -> None:
        b = bind(df, prefs)
        rows = zones.with_zone(b).select(*[c(x) for x in b.payload], "__zone")
        rows.repartitionByRange(F.col("__zone")).sortWithinPartitions("__zone").write.mode("overwrite").parquet(f"{out}/batch={batch}")

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def window_frontier(df: DataFrame, prefs: str, ts: str, width: str, slide: str | None = None, gap: str | None = None, watermark: str = "10 minutes") -> DataFrame:
    """The frontier of each tumbling or sliding window, final once the watermark has passed it, with start and end.

    A stream's state is the frontier of each open window, not its rows; rows older than the watermark are dropped.
    A batch frame gives all windows, each reduced in every partition first. Sessions (``gap``) may merge until they
    end: their rows are kept till then, so they suit small sessions only.
    """
    if gap:
        return _session_frontier(df, prefs, ts, gap, watermark)
    frame = F.window(c(ts), width, slide) if slide else F.window(c(ts), width)
    if not df.isStreaming:
        placed = df.withColumn("__window", frame).select(F.col("__window.start").alias("start"), F.col("__window.end").alias("end"), *[c(x) for x in df.columns])
        return by_group(placed, prefs, ["start", "end"])
    ship(df.sparkSession)
    b = bind(df.withWatermark(ts, watermark), prefs)
    names, payload = d_cols(b.d), b.payload
    rows = b.df.withColumn("__window", frame).select(F.col("__window.start").alias("start"), F.col("__window.end").alias("end"), *[c(x) for x in b.df.columns])

    def fold(key, frames, state):
        import pandas as pd

        if state.hasTimedOut:
            held = pickle.loads(state.get[0])
            state.remove()
            held = held[payload]
            held.insert(0, "start", key[0])
            held.insert(1, "end", key[1])
            yield held
            return
        parts = [pickle.loads(state.get[0])] if state.exists else []
        for f in frames:
            f = f[[*payload, *names]]
            x = pd.concat([*parts, f], ignore_index=True) if parts else f
            parts = [x.iloc[frontier([x[n].to_numpy() for n in names])].reset_index(drop=True)]
        state.update((pickle.dumps(parts[0]),))
        # the window is out when the watermark, which may have passed it, comes to its end
        state.setTimeoutTimestamp(max(int(key[1].timestamp() * 1000), state.getCurrentWatermarkMs() + 1))

    spec = ", ".join(f"`{x}` {df.schema[x].dataType.simpleString()}" for x in payload)
    return rows.groupBy("start", "end").applyInPandasWithState(fold, f"start timestamp, end timestamp, {spec}", "rows binary", "append", GroupStateTimeout.EventTimeTimeout)


def _session_frontier(df: DataFrame, prefs: str, ts: str, gap: str, watermark: str) -> DataFrame:
    b = bind(df, prefs)
    ship(df.sparkSession)
    names = d_cols(b.d)
    rows = b.df.withWatermark(ts, watermark) if b.df.isStreaming else b.df
    grouped = rows.groupBy(F.session_window(c(ts), gap).alias("__window")).agg(F.collect_list(F.struct(*[c(x) for x in b.df.columns])).alias("__rows"))

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for t in batches:
            for i in range(t.num_rows):
                some = pa.RecordBatch.from_struct_array(t.column("__rows")[i].values)
                part = some.take(pa.array(frontier([some.column(n).to_numpy(zero_copy_only=False) for n in names])))
                ends = [pa.array([t.column(k)[i].as_py()] * part.num_rows, t.schema.field(k).type) for k in ("start", "end")]
                yield pa.RecordBatch.from_arrays([*ends, *part.columns], ["start", "end", *part.schema.names])

    flat = grouped.select(F.col("__window.start").alias("start"), F.col("__window.end").alias("end"), "__rows")
    return flat.mapInArrow(run, f"start timestamp, end timestamp, {schema_of(b.df)}").select("start", "end", *[c(x) for x in b.payload])


def running_frontier(stream: DataFrame, prefs: str, key: str, id_col: str) -> DataFrame:
    """Update mode: (key, id, change) where change is add or evict; state is the current frontier of each key.

    A later, better row evicts earlier ones, so an append-only reading would be wrong.
    """
    b = bind(stream, prefs)
    ship(stream.sparkSession)
    d = b.d

    def fold(k, frames, state):
        import pandas as pd

        ids, flat = list(state.get[0]) if state.exists else [], list(state.get[1]) if state.exists else []
        before = set(ids)
        x = np.array(flat, float).reshape(-1, d)
        for f in frames:
            ids += f["id"].tolist()
            x = np.concatenate([x, f[[f"__d{j}" for j in range(d)]].to_numpy(float)])
            keep = frontier(list(x.T))
            ids, x = [ids[i] for i in keep], x[keep]
        state.update((ids, x.ravel().tolist()))
        now = set(ids)
        yield pd.DataFrame([(k[0], i, "add") for i in sorted(now - before)] + [(k[0], i, "evict") for i in sorted(before - now)], columns=["key", "id", "change"])

    rows = b.df.select(c(key).alias("key"), c(id_col).cast("long").alias("id"), *[F.col(n).cast("double") for n in d_cols(d)])
    kind = rows.schema["key"].dataType.simpleString()
    return rows.groupBy("key").applyInPandasWithState(fold, f"key {kind}, id long, change string", "ids array<long>, x array<double>", "update", GroupStateTimeout.NoTimeout)


def stream_boxes(stream: DataFrame, boxes: DataFrame, dims: list[str]) -> DataFrame:
    """Which standing boxes (query_id, lo array, hi array) each new row falls into: a range join with a static side.

    The boxes are broadcast; Spark checks their size against its broadcast limit unless they are few.
    """
    inside = F.lit(True)
    for j, x in enumerate(dims):
        inside = inside & (c(x) >= F.col("lo")[j]) & (c(x) <= F.col("hi")[j])
    return stream.join(boxes, inside)
