"""What the operators of this subpackage share: tables, the shared folder, Arrow text buffers."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterable, Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from py4j.protocol import Py4JJavaError
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.shared import shared_folder, written
from ..sources.tables import load as load_table


#: Bytes of rows that are sent to Python at once; Spark's own bound counts rows, and texts may be long.
ARROW_BYTES = 4 << 20


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table; from then on Spark sends rows to Python in batches of ARROW_BYTES, or of one longer row."""
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(ARROW_BYTES))
    return load_table(spark, sf_dir, name)


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def drop_shuffle_files(spark: SparkSession) -> None:
    """Lets Spark's cleaner remove shuffle files of plans that are done; their results are in files by now. What the driver
    no longer needs goes as well."""
    gc.collect()
    release_memory()
    spark.sparkContext._jvm.System.gc()
    trim_driver(spark)


def trim_driver(spark: SparkSession) -> None:
    """The driver's JVM gives back what it has freed outside its heap. Buffers, the compiler and hundreds of threads use
    the C library's memory, which keeps what they free. A JVM without this command goes on as it is."""
    context = spark.sparkContext
    jvm, array = context._jvm, context._gateway.new_array
    kinds, args = array(jvm.Class, 4), array(jvm.Object, 4)
    for i, kind in enumerate(("javax.management.ObjectName", "java.lang.String", "[Ljava.lang.Object;", "[Ljava.lang.String;")):
        kinds[i] = jvm.Class.forName(kind)
    args[0], args[1] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap"
    args[2], args[3] = array(jvm.Object, 0), array(jvm.String, 0)
    try:
        # by reflection, as the class of the server is hidden from py4j
        jvm.Class.forName("javax.management.MBeanServerConnection").getMethod("invoke", kinds).invoke(jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer(), args)
    except Py4JJavaError:  # another JVM or C library
        pass


def shrink_heaps(spark: SparkSession) -> None:
    """Executors collect their garbage and give back what their heaps then have free: a heap that has grown keeps its size
    otherwise, beside the memory that Python takes."""
    n = spark.sparkContext.defaultParallelism  # a task for each core, so that every executor gets some
    spark.range(0, n, 1, n).select(F.expr("java_method('java.lang.System', 'gc')").alias("gc")).write.format("noop").mode("overwrite").save()


def filesystem(uri: str) -> tuple[pafs.FileSystem, str]:
    if uri.startswith("file:"):
        return pafs.LocalFileSystem(), "/" + uri[5:].lstrip("/")
    return pafs.FileSystem.from_uri(uri)


def n_partitions(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def string_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of an Arrow string column without a copy where its layout allows it; null is empty."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    if pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type):
        kind = np.int64
    else:
        kind = np.int32
    _, offsets, data = column.buffers()
    if len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    at = np.frombuffer(offsets, kind)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    body = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return body[at[0] : at[-1]], at - at[0]


def sliced(batches: Iterable[pa.RecordBatch], column: str, most_bytes: int) -> Iterable[pa.RecordBatch]:
    """Cuts batches at rows so that column has about most_bytes in each; one longer row stands alone."""
    for batch in batches:
        _, at = string_buffers(batch.column(batch.schema.get_field_index(column)))
        low = 0
        while low < batch.num_rows:
            high = max(low + 1, int(np.searchsorted(at, at[low] + most_bytes, side="right")) - 1)
            yield batch.slice(low, high - low)
            low = high


#: Bits of a bitmap of keys that tasks are sent, and of one of its pieces.
KEY_BITS, PIECE_BITS = 1 << 26, 1 << 15


def bitmap(rows: DataFrame, bit: Column) -> DataFrame:
    """k, bits: the places bit of rows, in pieces of PIECE_BITS bits."""
    places = rows.select(bit.alias("b")).filter("b IS NOT NULL")
    return places.groupBy(F.expr(f"b DIV {PIECE_BITS}").alias("k")).agg(F.bitmap_construct_agg(F.col("b") % PIECE_BITS).alias("bits"))


def possibly(rows: DataFrame, key: Column, keys: DataFrame) -> DataFrame:
    """Rows whose key may be among keys (key), by a bitmap of 8 MB at most: the others need not be shuffled or sent to Python.

    It only spares work: however many keys there are, no row with one of them is lost, and others may stay. Null keys go.
    """
    bit = lambda c: F.pmod(F.xxhash64(c), F.lit(KEY_BITS))
    pieces = bitmap(keys, F.when(F.col("key").isNotNull(), bit(F.col("key")))).select(F.struct("k", "bits").alias("_piece"))
    at = rows.select(F.struct(*[rows[c] for c in rows.columns]).alias("_row"), key.alias("_key")).filter("_key IS NOT NULL")
    met = at.withColumn("_bit", bit(F.col("_key"))).join(F.broadcast(pieces), F.expr(f"_bit DIV {PIECE_BITS} = _piece.k"))
    byte = f"cast(conv(hex(substring(_piece.bits, cast(_bit % {PIECE_BITS} DIV 8 AS int) + 1, 1)), 16, 10) AS int)"
    return met.filter(F.expr(f"shiftright({byte}, cast(_bit % 8 AS int)) & 1 = 1")).select("_row.*")


def release_memory() -> None:
    """Gives a worker's freed memory back to the system; workers outlive their tasks."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


@contextmanager
def no_cycle_search() -> Iterator[None]:
    """Keeps Python from searching large tables of strings and numbers for cycles, of which they have none."""
    was = gc.isenabled()
    gc.disable()
    try:
        yield
    finally:
        if was:
            gc.enable()


_HELD: dict[str, Callable[[], None]] = {}


def claim_memory(owner: str, clear: Callable[[], None] | None = None) -> None:
    """Called at the start of a task: drops what tasks of other owners have left in this worker's memory, such as word
    tables, and says how to drop what this one will leave. Workers serve one operator after another."""
    others = [k for k in _HELD if k != owner]
    for k in others:
        _HELD.pop(k)()
    if others:
        release_memory()
    if clear:
        _HELD[owner] = clear
