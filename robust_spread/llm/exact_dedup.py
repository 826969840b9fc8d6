"""Exact deduplication as a stateful stream.

Documents arrive as micro-batches. State keyed by the digest of the normalised text lives in RocksDB on disk and
never expires; it holds the digest, how often it came, and the stable id and content locator of the row that stays.
Every digest that came more than once is a hit: the full normalised bytes of its rows are compared, so that two
texts with one digest would still be told apart.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import drop_shuffle_files, load, shared_folder, text_or_empty, written

#: The white space that comparison ignores.
IGNORED = " \t\n\x0b\x0c\r"
ROCKSDB = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
STREAM_CONF = {
    "spark.sql.streaming.stateStore.providerClass": ROCKSDB,
    # Each store would otherwise reserve 4 MB of disk for its manifest, however little it holds.
    "spark.sql.streaming.stateStore.rocksdb.allowFAllocate": "false",
    # Memory outside the heap: many stores share an executor, and together they take so much.
    "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage": "true",
    "spark.sql.streaming.stateStore.rocksdb.maxMemoryUsageMB": "96",
    "spark.sql.streaming.stateStore.rocksdb.writeBufferSizeMB": "4",
    "spark.sql.streaming.stateStore.rocksdb.blockCacheSizeMB": "2",
}


def normalised(text: Column) -> Column:
    return F.translate(text, IGNORED, "")


def sha256(body: Column) -> Column:
    return F.sha2(body, 256)


def _stay(points: str, doc_id: str, locator: str) -> Column:
    """Largest for the row that stays: most code points, then smallest id (~x falls as x rises and cannot overflow)."""
    return F.struct(F.col(points), F.bitwise_not(F.col(doc_id)).alias("inverse_id"), F.col(locator))


def _exists(spark: SparkSession, uri: str) -> bool:
    path = spark._jvm.org.apache.hadoop.fs.Path(uri)
    return path.getFileSystem(spark._jsc.hadoopConfiguration()).exists(path)


def run_stream(digests: DataFrame, path: str, folder: str, max_bytes_per_trigger: int | None = None) -> DataFrame:
    """Streams the staged digests at path through keyed state; returns the state: one row per digest.

    A restart with the same folder goes on from the stream's checkpoint; a repeated batch overwrites its own files.
    """
    spark = digests.sparkSession
    was = {k: spark.conf.get(k, None) for k in STREAM_CONF}
    for k, v in STREAM_CONF.items():
        spark.conf.set(k, v)
    try:
        source = spark.readStream.schema(digests.schema)
        if max_bytes_per_trigger:
            source = source.option("maxBytesPerTrigger", max_bytes_per_trigger)
        keyed = (
            source.parquet(path)
            .groupBy("text_sha256")
            .agg(F.count(F.lit(1)).alias("group_size"), F.max(_stay("n_points", "doc_id", "locator")).alias("stay"))
        )

        def keep_update(rows: DataFrame, batch_id: int) -> None:
            rows.write.mode("overwrite").parquet(f"{folder}/state/batch={batch_id}")

        query = (
            keyed.writeStream.outputMode("update")
            .foreachBatch(keep_update)
            .option("checkpointLocation", f"{folder}/stream")
            .trigger(availableNow=True)
            .start()
        )
        query.awaitTermination()
    finally:
        for k, v in was.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    schema = keyed.schema.add("batch", "long")
    updates = spark.read.schema(schema).parquet(f"{folder}/state") if query.lastProgress and _exists(spark, f"{folder}/state") else spark.createDataFrame([], schema)
    latest = updates.groupBy("text_sha256").agg(F.max(F.struct("batch", "group_size", "stay")).alias("u"))
    return latest.select("text_sha256", F.col("u.group_size").alias("group_size"), F.col("u.stay.locator").alias("stay_locator"), F.bitwise_not(F.col("u.stay.inverse_id")).alias("keep_id"))


def deduplicate(docs: DataFrame, folder: str | None = None, max_bytes_per_trigger: int | None = None, digest: Callable[[Column], Column] = sha256) -> DataFrame:
    """One row per row of docs (doc_id, text): doc_id, keep_id, group_size, kept, text_sha256.

    Null text counts as empty, so empty, blank and null texts are one group. A null doc_id ranks after all others.
    Of rows that repeat an id too, one stays. An empty table gives no rows; other columns of docs are not read.
    digest is a parameter so that tests can force clashes; group ids are exact under any digest.
    """
    spark = docs.sparkSession
    folder = folder or shared_folder(spark, "exact_dedup")
    text = text_or_empty()
    locator = F.concat_ws("#", F.input_file_name(), F.lpad(F.monotonically_increasing_id().cast("string"), 20, "0"))
    digests = written(docs.select("doc_id", digest(normalised(text)).alias("text_sha256"), F.char_length(text).cast("long").alias("n_points"), locator.alias("locator")), folder, "digests")
    state = written(run_stream(digests, f"{folder}/digests", folder, max_bytes_per_trigger), folder, "keyed")
    drop_shuffle_files(spark)
    hits = digests.join(state.filter("group_size > 1").select("text_sha256"), "text_sha256", "left_semi").select("doc_id").distinct()
    full = docs.select("doc_id", normalised(text).alias("body")).alias("d").join(hits.alias("h"), F.expr("d.doc_id <=> h.doc_id"), "left_semi")
    bodies = full.groupBy(digest(F.col("body")).alias("text_sha256"), "body").agg(F.count(F.lit(1)).alias("n"))
    clashes = written(bodies.groupBy("text_sha256").agg(F.count(F.lit(1)).alias("n_bodies")).filter("n_bodies > 1").select("text_sha256"), folder, "clashes")
    drop_shuffle_files(spark)
    same = digests.join(state, "text_sha256").select("doc_id", "keep_id", "group_size", (F.col("locator") == F.col("stay_locator")).alias("kept"), "text_sha256")
    if clashes.isEmpty():
        return same
    return same.join(clashes, "text_sha256", "left_anti").unionByName(_told_apart(docs, clashes, digest))


def _told_apart(docs: DataFrame, clashes: DataFrame, digest: Callable[[Column], Column]) -> DataFrame:
    """The same columns for the digests that stand for more than one text."""
    text = text_or_empty()
    rows = docs.select("doc_id", normalised(text).alias("body"), F.char_length(text).alias("n_points")).withColumn("text_sha256", digest(F.col("body"))).join(clashes, "text_sha256", "left_semi")
    group = Window.partitionBy("text_sha256", "body")
    ranked = group.orderBy(F.col("n_points").desc(), F.col("doc_id").asc_nulls_last())
    return rows.select("doc_id", F.first("doc_id").over(ranked).alias("keep_id"), F.count(F.lit(1)).over(group).alias("group_size"), (F.row_number().over(ranked) == 1).alias("kept"), "text_sha256")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the rows of docs that stay, as they are.

    Null, empty and blank texts are one group, null ids come last, and of rows with one id and one normalised text the longest
    stays, any one of equal ones. Columns may have any names. No rows give no rows.
    """
    decided = deduplicate(docs)
    stay = decided.filter("kept").select("doc_id", "text_sha256")
    text = text_or_empty()
    rows = docs.select(F.struct(*docs.columns).alias("row"), F.col("doc_id"), F.sha2(normalised(text), 256).alias("sha"), F.char_length(text).alias("points"))
    rows = rows.alias("d").join(stay.alias("s"), F.expr("d.doc_id <=> s.doc_id AND d.sha = s.text_sha256"), "left_semi")
    repeated = decided.groupBy("doc_id", "text_sha256").agg(F.count(F.lit(1)).alias("n")).filter("n > 1")
    if not repeated.isEmpty():
        rank = F.row_number().over(Window.partitionBy("doc_id", "sha").orderBy(F.desc("points")))
        rows = rows.withColumn("rank", rank).filter("rank = 1")
    return rows.select("row.*")


def op6_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """deduplicate() on all documents."""
    return deduplicate(load(spark, sf_dir, "documents"))


OP6_SQL = """
WITH t AS (
  SELECT doc_id, length(coalesce(text, '')) AS points, regexp_replace(coalesce(text, ''), '[\\x20\\x09-\\x0D]', '', 'g') AS body FROM documents
), g AS (
  SELECT body, count(*) AS group_size, first(doc_id ORDER BY points DESC, doc_id) AS keep_id FROM t GROUP BY body
)
SELECT t.doc_id, g.keep_id, g.group_size, t.doc_id = g.keep_id AS kept, sha256(t.body) AS text_sha256
FROM t JOIN g USING (body)
"""
