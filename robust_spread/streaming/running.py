"""One-scan deviation over streams: counts per bucket are the state, so an update costs the same however long it runs."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..functions.columns import bucket_index, bucket_sign, ln_gamma_of
from ..functions.sqlapi import finish_array, mad_from_sketch, mad_from_values
from ..operators.scan import mad_from_sketch as finish_rows
from ..sources.tables import load, normalise

ROCKSDB = {"spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider", "spark.sql.streaming.stateStore.rocksdb.allowFAllocate": "false"}


def read_events(spark: SparkSession, sf_dir: str, files_per_trigger: int | None = None) -> DataFrame:
    """Events as a stream of files, ts as a timestamp that watermarks take."""
    reader = spark.readStream.schema(load(spark, sf_dir, "events").schema)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(f"{sf_dir}/events.parquet*").withColumn("ts", F.col("ts").cast("timestamp"))


def _await(query: StreamingQuery) -> StreamingQuery:
    query.awaitTermination()
    return query


def sketch_stream(stream: DataFrame, col: str, alpha: float, by: Sequence[str] = ()) -> DataFrame:
    """k0.., sgn, idx, cnt: the running sketch."""
    values = normalise(stream, col, by)
    names = [f"k{i}" for i in range(len(by))]
    g = ln_gamma_of(alpha)
    return values.select(*names, bucket_sign(F.col("v")).alias("sgn"), bucket_index(F.col("v"), g).alias("idx")).groupBy(*names, "sgn", "idx").agg(F.count(F.lit(1)).alias("cnt"))


def run_sketch(stream: DataFrame, col: str, alpha: float, folder: str, by: Sequence[str] = ()) -> StreamingQuery:
    """Takes what is there and writes changed buckets, a folder per batch; a batch that is repeated replaces its own."""

    def keep(rows: DataFrame, batch_id: int) -> None:
        rows.write.mode("overwrite").parquet(f"{folder}/buckets/batch={batch_id}")

    writer = sketch_stream(stream, col, alpha, by).writeStream.outputMode("update").foreachBatch(keep)
    return _await(writer.option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start())


def latest_sketch(spark: SparkSession, folder: str) -> DataFrame:
    """The running sketch: of each bucket the count of the last batch that changed it."""
    rows = spark.read.option("basePath", f"{folder}/buckets").parquet(f"{folder}/buckets/batch=*")
    names = [c for c in rows.columns if c not in ("cnt", "batch")]
    return rows.groupBy(*names).agg(F.max_by("cnt", "batch").alias("cnt")).withColumn("far", F.col("idx"))


def running_mad(stream: DataFrame, col: str, alpha: float, folder: str, by: Sequence[str] = ()) -> DataFrame:
    """The one-scan result over all that the stream has brought; call it again with the same folder to go on."""
    run_sketch(stream, col, alpha, folder, by)
    return finish_rows(latest_sketch(stream.sparkSession, folder), alpha, by)


def windowed_mad(stream: DataFrame, col: str, alpha: float, ts: str = "ts", length: str = "1 day", slide: str | None = None, late: str = "1 hour", by: Sequence[str] = ()) -> DataFrame:
    """Per window and key: start, end, n, mad, bound, once the watermark has passed the window. For append mode.

    Rows later than the watermark allows are dropped and counted in the query's progress.
    """
    g, names = ln_gamma_of(alpha), list(by)
    rows = stream.withWatermark(ts, late).filter(F.col(col).isNotNull())
    counts = rows.groupBy(F.window(ts, length, slide or length), *names, bucket_sign(F.col(col)).alias("sgn"), bucket_index(F.col(col), g).alias("idx")).agg(F.count(F.lit(1)).alias("cnt"))
    whole = counts.groupBy("window", *names).agg(F.collect_list(F.struct("sgn", "idx", "cnt")).alias("sketch"))
    return whole.withColumn("r", mad_from_sketch("sketch", F.lit(alpha))).select(F.col("window.start").alias("start"), F.col("window.end").alias("end"), *names, "r.n", "r.mad", "r.bound")


def session_mad_stream(stream: DataFrame, col: str, alpha: float, user: str = "user_id", ts: str = "ts", gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """Per user session: its values are gathered first, since buckets of a session would be sessions of their own."""
    rows = stream.withWatermark(ts, late).groupBy(F.session_window(ts, gap), user).agg(F.collect_list(col).alias("v"))
    return rows.withColumn("r", mad_from_values("v", F.lit(alpha))).select(F.col("session_window.start").alias("start"), user, "r.n", "r.mad", "r.bound")


def moved_mad(stream: DataFrame, col: str, alpha: float, by: str, eps: float) -> DataFrame:
    """by, n, mad, bound whenever a key's estimate has moved by more than eps of itself. State: the key's bucket counts."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        from ..functions import kernel

        counts: dict[tuple[int, int], int] = {}
        last = -1.0
        if state.exists:
            sgn, idx, cnt, last = state.get
            counts = dict(zip(zip(sgn, idx, strict=True), cnt, strict=True))
        for b in batches:
            for k, c in kernel.sketch(b[col].dropna().tolist(), alpha).items():
                counts[k] = counts.get(k, 0) + c
        if not counts:
            return
        r = finish_array([{"sgn": s, "idx": i, "cnt": c} for (s, i), c in counts.items()], alpha)
        told = last < 0 or abs(r["mad"] - last) > eps * last
        state.update(([k[0] for k in counts], [k[1] for k in counts], list(counts.values()), r["mad"] if told else last))
        if told:
            yield pd.DataFrame({by: [key[0]], "n": [r["n"]], "mad": [r["mad"]], "bound": [r["bound"]]})

    kind = stream.schema[by].dataType.simpleString()
    return stream.select(by, col).groupBy(by).applyInPandasWithState(step, f"{by} {kind}, n long, mad double, bound double", "sgn array<long>, idx array<long>, cnt array<long>, last double", "update", "NoTimeout")


def flagged(stream: DataFrame, stats: DataFrame, col: str, k: float, by: Sequence[str] = ()) -> DataFrame:
    """Stream rows with outlier, against a table of center and spread that is read again in each batch."""
    from ..operators.outliers import is_outlier, with_stats

    return with_stats(stream, stats, by).withColumn("outlier", is_outlier(F.col(col).cast("double"), k))


def distinct_events(stream: DataFrame, key: str = "event_id", ts: str = "ts", late: str = "1 hour") -> DataFrame:
    """The stream without repeats of key that come within the watermark."""
    return stream.withWatermark(ts, late).dropDuplicatesWithinWatermark([key])


def collected(stream: DataFrame, folder: str, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there into files and reads them."""
    if mode == "append":
        writer = stream.writeStream.outputMode("append").format("parquet").option("path", f"{folder}/out")
    else:
        writer = stream.writeStream.outputMode(mode).foreachBatch(lambda rows, i: rows.write.mode("overwrite").parquet(f"{folder}/out/batch={i}"))
    query = writer.option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    out = stream.sparkSession.read.schema(stream.schema)
    return out.parquet(f"{folder}/out") if mode == "append" else out.option("recursiveFileLookup", "true").parquet(f"{folder}/out")


def dropped_rows(query: StreamingQuery) -> int:
    """Rows that came later than the watermark allowed."""
    return sum(int(s.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for s in p["stateOperators"])
