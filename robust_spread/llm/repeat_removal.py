"""Removal of long repeated strings by suffix sorting with bucket pointers.

Every string of LENGTH bytes holds an anchor, its q-gram of least hash, and equal strings hold theirs at the same place.
So suffixes are sorted near anchors only: strings that share an anchor's q-gram form a bucket, and most buckets have one
member and end there. Stretches around anchors that are equal as a whole are repeated as a whole. For the other buckets
the stretches' bytes are fetched and their suffixes sorted: buckets by 8-byte q-grams are refined by sorting on the bucket
pointers of later offsets, and the new pointers serve the next refinement, so that 8 bytes become 16, 32, 64, 128, LENGTH.
A string whose last bucket holds another suffix is repeated.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import claim_memory, drop_shuffle_files, load, n_partitions, release_memory, shared_folder, sliced, string_buffers, text_or_empty, written
from .shingles import mix

LENGTH, GRAM, QGRAM = 200, 32, 8
BATCH_BYTES, FLUSH_ROWS, BUCKET_BYTES = 1 << 20, 1 << 18, 32 << 20
SORT_BYTES = 4 << 20
#: A longer text is searched in segments of so many starts, so that memory does not grow with it.
SEGMENT = 2 << 20
#: Rows that need no bucket are dealt out over so many.
LANES = 4096
PLACE_BITS = np.uint64(28)
NULL_ID = -(1 << 63)
_BASE = 0x9E3779B97F4A7C15
_BYTE = np.random.default_rng(5).integers(1, 1 << 63, 256, np.uint64) * np.uint64(2) + np.uint64(1)
#: Of each stretch: bucket, cross-task blob of stretches, or a stretch known to be repeated as a whole.
STRETCHES = "bucket int, blob binary, id long, t long, lo int, hi int"
FOUND = "id long, t long, lo int, hi int, g long, whole boolean"
#: What a blob holds of each stretch, as columns.
COLUMNS = (("g", "<u8"), ("x", "<u8"), ("lo", "<u4"), ("n", "<u2"), ("whole", "u1"), ("doc", "<u4"))
SCHEMA = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"


@lru_cache(maxsize=1)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    def table(base: int) -> np.ndarray:
        out = np.ones(n, np.uint64)
        size, step = 1, np.uint64(base)
        while size < n:
            more = min(size, n - size)
            np.multiply(out[:more], step, out=out[size : size + more])
            size, step = size + more, step * step
        return out

    with np.errstate(over="ignore"):
        return table(_BASE), table(pow(_BASE, -1, 1 << 64))


def stretches(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, ...]:
    """(g, x, first, last, text): hash of the anchor's q-gram, hash of the stretch around it with the anchor's place, first
    and last start of the strings that hold it as their anchor, number of the text. Strings do not cross texts."""
    starts_ok = np.zeros(len(data) + 1, np.int64)
    long = np.flatnonzero(np.diff(offsets) >= LENGTH)
    none = np.zeros(0, np.int64)
    if not len(long):
        return none.astype(np.uint64), none.astype(np.uint64), none, none, none
    starts_ok[offsets[long]] += 1
    starts_ok[offsets[long + 1] - LENGTH + 1] -= 1
    valid = np.cumsum(starts_ok)[: len(data)] > 0
    n = len(data)
    power, inverse = _powers(1 << max(16, (n + 1).bit_length()))
    with np.errstate(over="ignore"):
        total = np.empty(n + 1, np.uint64)
        total[0] = 0
        np.cumsum(_BYTE[data] * power[:n], out=total[1:])
        g = mix((total[GRAM:] - total[:-GRAM]) * inverse[: n + 1 - GRAM])
        places = np.arange(len(g), dtype=np.uint64)
        least = (g >> PLACE_BITS << PLACE_BITS) | places
        width, span = LENGTH - GRAM + 1, 1
        while 2 * span <= width:
            least = np.minimum(least[:-span], least[span:])
            span *= 2
        least = np.minimum(least[: n - LENGTH + 1], least[width - span : width - span + n - LENGTH + 1])
        s = np.flatnonzero(valid[: len(least)])
        anchor = (least[s] & np.uint64((1 << 28) - 1)).astype(np.int64)
        text = np.searchsorted(offsets, s, side="right") - 1
        new = np.concatenate(([True], (anchor[1:] != anchor[:-1]) | (text[1:] != text[:-1])))
        at = np.flatnonzero(new)
        first, last = s[at], s[np.append(at[1:], len(s)) - 1]
        anchor, text = anchor[at], text[at]
        x = mix((total[last + LENGTH] - total[first]) * inverse[first] + ((last - first).astype(np.uint64) << np.uint64(20)) + ((anchor - first).astype(np.uint64) << np.uint64(40)))
    return g[anchor], x, first, last, text


def _pack(rows: dict[str, np.ndarray], docs: tuple[np.ndarray, np.ndarray]) -> bytes:
    used, doc = np.unique(rows["doc"], return_inverse=True)
    parts = [np.array([len(doc), len(used)], "<u8").tobytes()]
    parts += [(doc if name == "doc" else rows[name]).astype(kind).tobytes() for name, kind in COLUMNS]
    return b"".join([*parts, docs[0][used].astype("<i8").tobytes(), docs[1][used].astype("<i8").tobytes()])


def _unpack(blob: bytes) -> dict[str, np.ndarray]:
    k, m = np.frombuffer(blob, "<u8", 2).tolist()
    at, out = 16, {}
    for name, kind in COLUMNS:
        out[name] = np.frombuffer(blob, kind, k, at)
        at += out[name].nbytes
    out["id"] = np.frombuffer(blob, "<i8", m, at)[out["doc"]]
    out["t"] = np.frombuffer(blob, "<i8", m, at + 8 * m)[out["doc"]]
    return out


def _repeated(g: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(order, group, size): an order of stretches by (g, x), the group of equal ones at each place, and group sizes."""
    order = np.lexsort((x, g))
    new = np.concatenate(([True], (g[order][1:] != g[order][:-1]) | (x[order][1:] != x[order][:-1])))
    group = np.cumsum(new) - 1
    return order, group, np.bincount(group)


def _scan(batches: Iterable[pa.RecordBatch], n_buckets: int) -> Iterator[pa.RecordBatch]:
    names = [c.split()[0] for c in STRETCHES.split(", ")]
    claim_memory("stretches", _powers.cache_clear)
    held, ids, ts, size, docs = [], [], [], 0, 0

    def flush() -> Iterator[pa.RecordBatch]:
        g, x, lo, n, doc = (np.concatenate(c) for c in zip(*held, strict=True))
        di, dt = np.concatenate(ids), np.concatenate(ts)
        order, group, sizes = _repeated(g, x)
        many = sizes[group] > 1
        first = np.concatenate(([True], group[1:] != group[:-1]))
        cover = order[many]
        if len(cover):  # equal stretches of one task: repeated as a whole, and one of them stands for all
            lane = -1 - (np.arange(len(cover)) % LANES)
            yield pa.RecordBatch.from_arrays([pa.array(lane.astype(np.int32)), pa.nulls(len(cover), pa.binary()), pa.array(di[doc[cover]]), pa.array(dt[doc[cover]]), pa.array(lo[cover].astype(np.int32)), pa.array((lo[cover] + n[cover] + LENGTH).astype(np.int32))], names)
        keep = order[first]
        rows = {"g": g[keep], "x": x[keep], "lo": lo[keep], "n": n[keep], "whole": many[first], "doc": doc[keep]}
        # an anchor has the least hash around, so its upper bits are mostly alike: buckets are dealt by the lower ones
        bucket = (rows["g"] & np.uint64(n_buckets - 1)).astype(np.int64)
        at = np.argsort(bucket, kind="stable")
        bucket, rows = bucket[at], {k: v[at] for k, v in rows.items()}
        cut = np.searchsorted(bucket, np.arange(n_buckets + 1))
        out = [(b, _pack({k: v[cut[b] : cut[b + 1]] for k, v in rows.items()}, (di, dt))) for b in np.unique(bucket).tolist()]
        k = len(out)
        yield pa.RecordBatch.from_arrays([pa.array([o[0] for o in out], pa.int32()), pa.array([o[1] for o in out], pa.binary()), pa.nulls(k, pa.int64()), pa.nulls(k, pa.int64()), pa.nulls(k, pa.int32()), pa.nulls(k, pa.int32())], names)

    for batch in sliced(batches, "text", BATCH_BYTES):
        data, offsets = string_buffers(batch.column("text"))
        for low in range(0, len(data), SEGMENT):
            high = min(len(data), low + SEGMENT + LENGTH - 1)
            g, x, first, last, text = stretches(data[low:high], np.clip(offsets, low, high) - low)
            if len(g):
                held.append((g, x, first + low - offsets[text], last - first, text + docs))
                size += len(g)
        ids.append(batch.column("id").to_numpy())
        ts.append(batch.column("t").to_numpy())
        docs += batch.num_rows
        if size >= FLUSH_ROWS:
            yield from flush()
            held, ids, ts, size, docs = [], [], [], 0, 0
    if size:
        yield from flush()
    release_memory()


def _bucket(blobs: list[bytes]) -> pa.RecordBatch | None:
    """Stretches of one bucket that are repeated as a whole (g null), and those whose suffixes must be sorted."""
    rows = [_unpack(b) for b in blobs]
    r = {k: np.concatenate([x[k] for x in rows]) for k in rows[0]}
    order, group, sizes = _repeated(r["g"], r["x"])
    g = r["g"][order]
    start = np.concatenate(([True], g[1:] != g[:-1]))
    of_g = np.cumsum(start) - 1
    first = np.concatenate(([True], group[1:] != group[:-1]))
    kinds = np.bincount(of_g[first])  # different stretches with this q-gram
    many = sizes[group] > 1
    cover = order[many & (r["whole"][order] == 0)]
    ask = first & (kinds[of_g] > 1)
    asked = order[ask]
    if not len(cover) + len(asked):
        return None
    both = np.concatenate([cover, asked])
    whole = np.concatenate([np.ones(len(cover), bool), many[ask] | (r["whole"][asked] == 1)])
    hashes = r["g"][both].view(np.int64)
    null = np.concatenate([np.ones(len(cover), bool), np.zeros(len(asked), bool)])
    return pa.RecordBatch.from_arrays([pa.array(r["id"][both]), pa.array(r["t"][both]), pa.array(r["lo"][both].astype(np.int32)), pa.array((r["lo"][both] + r["n"][both].astype(np.int64) + LENGTH).astype(np.int32)), pa.array(hashes, mask=null), pa.array(whole)], [c.split()[0] for c in FOUND.split(", ")])


def _buckets(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held, bucket = [], None
    names = [c.split()[0] for c in FOUND.split(", ")]
    for batch in batches:
        plain = batch.filter(pc.is_null(batch.column("blob")))
        if plain.num_rows:
            n = plain.num_rows
            yield pa.RecordBatch.from_arrays([*[plain.column(c) for c in ("id", "t", "lo", "hi")], pa.nulls(n, pa.int64()), pa.array(np.ones(n, bool))], names)
        batch = batch.filter(pc.is_valid(batch.column("blob")))
        for b, blob in zip(batch.column("bucket").to_pylist(), batch.column("blob"), strict=True):
            if b != bucket and held:
                if (found := _bucket(held)) is not None:
                    yield found
                held = []
            bucket = b
            held.append(blob.as_py())
    if held and (found := _bucket(held)) is not None:
        yield found
    release_memory()


def _cut(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Bytes of the stretches that must be sorted."""
    for batch in sliced(batches, "text", BATCH_BYTES):
        rows = []
        for i, t, asks, text in zip(batch.column("id").to_pylist(), batch.column("t").to_pylist(), batch.column("asks").to_pylist(), batch.column("text").to_pylist(), strict=True):
            data = text.encode()
            rows += [(a["g"], i, t, a["lo"], a["whole"], data[a["lo"] : a["hi"]]) for a in asks]
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.bool_(), pa.binary()), strict=True)], ["g", "id", "t", "lo", "whole", "data"])


def refine(texts: list[bytes], length: int = LENGTH, q: int = QGRAM) -> list[np.ndarray]:
    """For each text whether the string of the given length at each start has an equal elsewhere in texts.

    Pointers of suffixes that are alone in their bucket are -1 and leave the sort for good.
    """
    size = np.array([len(x) for x in texts])
    data = np.frombuffer(b"".join(texts), np.uint8)
    begin = np.cumsum(size) - size
    end = np.repeat(begin + size, size)
    place = np.arange(len(data))
    pad = np.concatenate([data, np.zeros(q, np.uint8)]).astype(np.uint64)
    key = np.zeros(len(data), np.uint64)
    for j in range(q):
        key = key << np.uint64(8) | pad[j : j + len(data)]
    active = np.flatnonzero(place + q <= end)
    pointer = np.full(len(data), -1, np.int64)

    def settle(at: np.ndarray, keys: np.ndarray) -> np.ndarray:
        """Gives suffixes at their new buckets and returns those that are not alone."""
        order = np.argsort(keys, kind="stable")
        new = np.concatenate(([True], keys[order][1:] != keys[order][:-1])) if len(order) else np.zeros(0, bool)
        bucket = np.cumsum(new) - 1
        many = np.bincount(bucket)[bucket] > 1 if len(bucket) else np.zeros(0, bool)
        pointer[:] = -1
        pointer[at[order[many]]] = bucket[many]
        return np.sort(at[order[many]])

    active, known = settle(active, key[active]), q
    while known < length:
        step = min(known, length - known)
        active = active[active + known + step <= end[active]]
        later = pointer[active + step]
        active, later = active[later >= 0], later[later >= 0]
        active = settle(active, pointer[active] * np.int64(len(data) + 1) + later)
        known += step
    out = np.zeros(len(data), bool)
    out[active] = True
    return [out[b : b + max(0, n - length + 1)] for b, n in zip(begin.tolist(), size.tolist(), strict=True)]


def _runs(flags: np.ndarray) -> list[tuple[int, int]]:
    edge = np.flatnonzero(np.diff(np.concatenate(([0], flags.astype(np.int8), [0]))))
    return list(zip(edge[::2].tolist(), edge[1::2].tolist(), strict=True))


def _sort(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Stretches come sorted by q-gram; those of one q-gram are sorted together, several q-grams at a time."""
    held, size, last = [], 0, None

    def flush() -> Iterator[pa.RecordBatch]:
        rows = []
        for (i, t, lo, whole, data), flags in zip(held, refine([h[4] for h in held]), strict=True):
            if not whole:
                rows += [(i, t, lo + a, lo + b - 1 + LENGTH) for a, b in _runs(flags)]
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), (pa.int64(), pa.int64(), pa.int32(), pa.int32()), strict=True)], ["id", "t", "lo", "hi"])

    for batch in batches:
        for row in zip(*[batch.column(c).to_pylist() for c in ("g", "id", "t", "lo", "whole", "data")], strict=True):
            if size >= SORT_BYTES and row[0] != last:
                yield from flush()
                held, size = [], 0
            last = row[0]
            held.append(row[1:])
            size += len(row[5])
    if held:
        yield from flush()
    release_memory()


def _digest(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in sliced(batches, "text", BATCH_BYTES):
        rows = []
        for i, spans, text in zip(batch.column("doc_id").to_pylist(), batch.column("spans").to_pylist(), batch.column("text").to_pylist(), strict=True):
            data, removed, n, at, kept = text.encode(), 0, 0, 0, hashlib.sha256()
            for lo, hi in merged([(s["lo"], s["hi"]) for s in spans or []]):
                kept.update(data[at:lo])
                removed, n, at = removed + hi - lo, n + 1, hi
            kept.update(data[at:])
            rows.append((i, len(data), removed, n, kept.hexdigest()))
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), (*[pa.int64()] * 4, pa.string()), strict=True)], [c.split()[0] for c in SCHEMA.split(", ")])


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Spans united where they meet or overlap, ascending."""
    out: list[list[int]] = []
    for lo, hi in sorted(spans):
        if out and lo <= out[-1][1]:
            out[-1][1] = max(hi, out[-1][1])
        else:
            out.append([lo, hi])
    return [tuple(x) for x in out]


def keyed(docs: DataFrame) -> DataFrame:
    """doc_id, id, t, text: (id, t) names a row by id and text; rows that repeat both share their name and their spans."""
    return docs.select("doc_id", F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)).alias("id"), F.xxhash64(text_or_empty()).alias("t"), text_or_empty().alias("text"))


def repeated_spans(docs: DataFrame, folder: str) -> DataFrame:
    """id, t, lo, hi: byte spans of keyed docs that are covered by strings of LENGTH bytes which start elsewhere too."""
    spark, rows = docs.sparkSession, keyed(docs)
    total = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n_buckets = 1 << max(0, int(np.ceil(np.log2(max(1, total / BUCKET_BYTES)))))
    parts = max(n_partitions(spark), n_buckets)
    found = rows.select("id", "t", "text").mapInArrow(lambda b: _scan(b, n_buckets), STRETCHES).repartition(parts, "bucket").sortWithinPartitions("bucket").mapInArrow(_buckets, FOUND)
    found = written(found, folder, "found")
    drop_shuffle_files(spark)
    asks = found.filter("g IS NOT NULL").groupBy("id", "t").agg(F.collect_list(F.struct("g", "lo", "hi", "whole")).alias("asks"))
    # rows that repeat are cut alike; what they hold is repeated as a whole, so that their number changes nothing
    texts = rows.select("id", "t", "text").join(asks, ["id", "t"])
    cut = texts.mapInArrow(_cut, "g long, id long, t long, lo int, whole boolean, data binary")
    sorted_ = written(cut.repartition(parts, "g").sortWithinPartitions("g").mapInArrow(_sort, "id long, t long, lo int, hi int"), folder, "sorted")
    drop_shuffle_files(spark)
    return found.filter("g IS NULL").select("id", "t", "lo", "hi").unionByName(sorted_)


def remove_repeats(docs: DataFrame, folder: str | None = None) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of each row of docs (doc_id, text).

    Null counts as empty; texts shorter than LENGTH bytes lose nothing. Rows that repeat a text lose all of it that a string
    of LENGTH bytes covers, and repeated ids are rows of their own. Other columns are not read; no rows give no rows.
    """
    folder = folder or shared_folder(docs.sparkSession, "repeat_removal")
    spans = repeated_spans(docs, folder).groupBy("id", "t").agg(F.collect_list(F.struct("lo", "hi")).alias("spans"))
    return keyed(docs).join(spans, ["id", "t"], "left").select("doc_id", "spans", "text").mapInArrow(_digest, SCHEMA)


def op2_repeat_removal(spark: SparkSession, sf_dir: str) -> DataFrame:
    """remove_repeats() on all documents, with their whole texts."""
    return remove_repeats(load(spark, sf_dir, "documents"))
