"""N-gram Jaccard self-join with adaptive multi-match prefixes, down to connected components.

Texts with equal shingle sets are one class. Shingles are ordered by estimated frequency, rare ones first. If two sets
overlap enough, then for every l up to that overlap their l-prefixes (the first size - least overlap + l shingles) share
l shingles or more. Each class takes the l whose prefix promises the least work: a longer prefix costs more rows, but a
candidate must then share l shingles before it is verified. A pair needs the smaller l of its two classes.

Components need a spanning set of links, not all of them. So rounds verify, for each class, some likely candidates outside
its component and merge components; a last round verifies every remaining candidate pair between two components. A link
between two components cannot be lost that way, and a large group of near copies costs a few pairs per member.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import claim_memory, drop_shuffle_files, load, n_partitions, possibly, release_memory, shared_folder, shrink_heaps, sliced, string_buffers, text_or_empty, written
from .components import merge_components
from .shingles import WORDS, mix, shingle_sets

SHARE = 75
BATCH_BYTES = 1 << 20
#: Shingles counted before local counts are handed on; one in so many of those that came once is handed on, for as many;
#: least estimate that counts as frequent.
WINDOW, SINGLES, LEAST_FREQUENT = 2_000_000, 8, 24
#: Rows of counts that are handed on at once: their other columns are null, but take room on the way.
COUNT_ROWS = 1 << 13
#: Bound on frequent shingles that tasks are sent: 16 bytes each.
MOST_FREQUENT = 1 << 20
#: Cost of verifying a candidate in rows of a prefix; candidates that a shingle not known to be frequent is thought to bring.
VERIFY_COST, RARE_CANDIDATES = 100.0, 0.05
FLUSH_ROWS, BUCKET_ROWS = 1 << 19, 1 << 19
MOST_CLASHES = 100_000
ROUNDS, HEADS = 2, 6

#: 64-bit words of a set's bitmap. Every bit that one set has and the other lacks is a shingle that they do not share.
BITMAP = 32
#: Groups of more classes compare bitmaps before a pair is made.
LARGE = 12

SCAN = "doc_id long, th long, cls long, check long, n int, prefix int, token long, df int, " + ", ".join(f"b{i} long" for i in range(BITMAP))
GROUPS = "g long, cls long, n int, l int, times int, base boolean, pos int"
GROUP_NAMES = [x.split()[0] for x in GROUPS.split(", ")]


def least_overlap(n: np.ndarray) -> np.ndarray:
    """Least intersection of a set of n with any partner."""
    return (n * SHARE + 99) // 100


def _overlap_needed(x: str, y: str) -> str:
    """SQL: least intersection of two sets that link, and of their prefixes, as far as the longer rest may hide it."""
    both = f"({SHARE} * ({x}.n + {y}.n) + {SHARE + 99}) DIV {SHARE + 100}"
    rest = lambda s: f"(({SHARE} * {s}.n + 99) DIV 100 - {s}.l)"
    return f"({both} - greatest({rest(x)}, {rest(y)}))"


def _may_link(x: str, y: str) -> str:
    """SQL: whether the first shingle that two sets share may be this one: all they share then lies from its places on."""
    return f"{SHARE} * ({x}n + {y}n) <= {SHARE + 100} * least({x}n - {x}pos, {y}n - {y}pos)"


def _bitmaps(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """(sets, BITMAP) words; shingles ascend within a set and bits with them, so each word is one run."""
    n = np.diff(bounds)
    out = np.zeros((len(n), BITMAP), np.uint64)
    if len(values):
        bit = values >> np.uint64(64 - (64 * BITMAP).bit_length() + 1)
        word = (bit >> np.uint64(6)).astype(np.int64)
        of = np.repeat(np.arange(len(n)), n) * BITMAP + word
        start = np.flatnonzero(np.concatenate(([True], of[1:] != of[:-1])))
        out.ravel()[of[start]] = np.bitwise_or.reduceat(np.uint64(1) << (bit & np.uint64(63)), start)
    return out


def _as_long(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def _classes(values: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two independent hashes of each set; 0 for an empty one."""
    n = np.diff(bounds)
    one, two = np.zeros(len(n), np.uint64), np.zeros(len(n), np.uint64)
    some = n > 0
    if some.any():
        at = bounds[:-1][some]
        with np.errstate(over="ignore"):
            one[some] = mix(np.add.reduceat(mix(values ^ np.uint64(0x5851F42D4C957F2D)), at) + n[some].astype(np.uint64))
            two[some] = mix(np.add.reduceat(mix(values ^ np.uint64(0x14057B7EF767814F)), at) + n[some].astype(np.uint64))
    return one, two


def _sets(batches: Iterable[pa.RecordBatch]) -> Iterator[tuple]:
    claim_memory("shingles")
    for batch in sliced(batches, "text", BATCH_BYTES):
        values, bounds = shingle_sets(*string_buffers(batch.column("text")), WORDS)
        yield batch, values, bounds, *_classes(values, bounds)
    release_memory()


def _scan(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A row per text with its class, and local counts of shingles in a window of texts.

    A shingle that comes once in each of many windows must be known as frequent, too, however many tasks there are: of those
    that came once a share is handed on, chosen anew in each window, with a weight that makes estimates fair.
    """
    from pyspark import TaskContext

    names = [x.split()[0] for x in SCAN.split(", ")]
    held, size, seen = [], 0, set()
    task = TaskContext.get()
    rng = np.random.default_rng(task.partitionId() if task else 0)

    def counts() -> Iterator[pa.RecordBatch]:
        token, df = np.unique(np.concatenate(held), return_counts=True)
        chosen = mix(token ^ rng.integers(0, 1 << 63, dtype=np.uint64)) % np.uint64(SINGLES) == 0
        often = (df > 1) | chosen
        token, df = token[often], np.where(df[often] > 1, df[often], SINGLES)
        held.clear()
        for low in range(0, len(token), COUNT_ROWS):
            t, d = token[low : low + COUNT_ROWS], df[low : low + COUNT_ROWS]
            none = pa.nulls(len(t), pa.int64())
            small = none.cast(pa.int32())
            yield pa.RecordBatch.from_arrays([none, none, none, none, small, small, pa.array(_as_long(t)), pa.array(d.astype(np.int32)), *[none] * BITMAP], names)

    for batch, values, bounds, one, two in _sets(batches):
        n = np.diff(bounds)
        none = pa.nulls(len(n), pa.int64())
        yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()), batch.column("th"), pa.array(_as_long(one)), pa.array(_as_long(two)), pa.array(n.astype(np.int32)), pa.array((n - least_overlap(n) + (n > 0)).astype(np.int32)), none, none.cast(pa.int32()), *[pa.array(_as_long(np.ascontiguousarray(b))) for b in _bitmaps(values, bounds).T]], names)
        for i, c in enumerate(one.tolist()):
            if n[i] and c not in seen:
                seen.add(c)
                held.append(values[bounds[i] : bounds[i + 1]])
                size += int(n[i])
        if size >= WINDOW:
            yield from counts()
            held, size, seen = [], 0, set()
    if held:
        yield from counts()


class Order:
    """The global order of shingles: (estimated frequency, hash). It decides cost only, never which pairs link."""

    def __init__(self, tokens: np.ndarray, df: np.ndarray, clashes: np.ndarray):
        at = np.argsort(tokens)
        self.tokens, self.df, self.clashes = tokens[at], df[at], set(clashes.tolist())
        self.maybe = np.zeros(1 << 20, bool)
        self.maybe[(self.tokens & np.uint64((1 << 20) - 1)).astype(np.int64)] = True

    def frequency(self, values: np.ndarray) -> np.ndarray:
        out = np.zeros(len(values), np.int64)
        if len(self.tokens):
            some = np.flatnonzero(self.maybe[(values & np.uint64((1 << 20) - 1)).astype(np.int64)])
            v = values[some]
            at = np.minimum(np.searchsorted(self.tokens, v), len(self.tokens) - 1)
            out[some] = np.where(self.tokens[at] == v, self.df[at], 0)
        return out

    def name(self, one: np.ndarray, two: np.ndarray) -> np.ndarray:
        """The class of each text; where one hash stands for two sets, the other hash names them."""
        if self.clashes:
            turn = np.fromiter((c in self.clashes for c in one.tolist()), bool, len(one))
            return np.where(turn, two, one)
        return one


def prefix_and_l(n: int, frequency: np.ndarray) -> tuple[int, int]:
    """(length of the prefix, l) of a set of n whose ascending frequencies are given: the cheapest l.

    The l-prefix costs its rows and the candidates that its shingles bring, of which one in l comes to verification.
    A set with more rare shingles than a partner may lack has none but rare ones in its shortest prefix, so that every
    partner shares one of those; its l grows only while that stays so, and it never meets others at a frequent shingle.
    """
    need = int(least_overlap(np.int64(n)))
    base = n - need + 1
    rare = int(np.searchsorted(frequency, 1)) if frequency[-1] else n
    last = min(n, rare) if rare >= base else n
    rows = np.arange(base, last + 1)
    brought = RARE_CANDIDATES * rows if rare >= base else np.cumsum(np.maximum(frequency, RARE_CANDIDATES))[base - 1 :]
    l = int(np.argmin(rows + VERIFY_COST * brought / np.arange(1, len(rows) + 1))) + 1
    return base + l - 1, l


def _prefixes(batches: Iterable[pa.RecordBatch], order: Order, n_buckets: int) -> Iterator[pa.RecordBatch]:
    """Prefix shingles as sorted blobs per bucket; those known to be frequent as rows of their own."""
    # prefixes hold the least hashes of their sets, so buckets are dealt by low bits
    spare = np.uint64(n_buckets.bit_length() - 1)
    held, size, seen = [], 0, set()
    names = ["bucket", "blob", "g", "cls", "n", "l", "base", "pos"]

    def flush() -> Iterator[pa.RecordBatch]:
        token, cls, n, l, df, base, pos = (np.concatenate(x) for x in zip(*held, strict=True))
        often = df > 0
        if often.any():
            k = int(often.sum())
            lane = -1 - (cls[often] % np.uint64(n_buckets)).astype(np.int32)
            yield pa.RecordBatch.from_arrays([pa.array(lane), pa.nulls(k, pa.binary()), pa.array(_as_long(token[often])), pa.array(_as_long(cls[often])), pa.array(n[often]), pa.array(l[often]), pa.array(base[often]), pa.array(pos[often])], names)
        token, cls, n, l, base, pos = (x[~often] for x in (token, cls, n, l, base, pos))
        bucket = (token & np.uint64(n_buckets - 1)).astype(np.int32)
        at = np.lexsort((token, bucket))
        token, cls, n, l, base, pos, bucket = token[at], cls[at], n[at], l[at], base[at], pos[at], bucket[at]
        # n and l go once per class and bucket, tokens without the bits that the bucket has
        cut = np.searchsorted(bucket, np.arange(n_buckets + 1))
        rows = []
        for b in np.unique(bucket).tolist():
            s = slice(cut[b], cut[b + 1])
            rows.append((b, _pack((token[s] >> spare) & np.uint64((1 << 47) - 1), cls[s], n[s], l[s], base[s], pos[s])))
        k = len(rows)
        if k:
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.binary()), *[pa.nulls(k, t) for t in (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.bool_(), pa.int32())]], names)

    for _, values, bounds, one, two in _sets(batches):
        cls, df = order.name(one, two), order.frequency(values)
        for i, c in enumerate(cls.tolist()):
            low, high = bounds[i], bounds[i + 1]
            n = int(high - low)
            if not n or c in seen:
                continue
            seen.add(c)
            v, f = values[low:high], df[low:high]
            if f.any():
                at = np.argsort(f, kind="stable")
                v, f = v[at], f[at]
            p, l = prefix_and_l(n, f)
            place = np.arange(p, dtype=np.int32)
            held.append((v[:p], np.full(p, c, np.uint64), np.full(p, n, np.int32), np.full(p, l, np.int32), f[:p], place <= p - l, place))
            size += p
        if size >= FLUSH_ROWS:
            yield from flush()
            held, size, seen = [], 0, set()
    if held:
        yield from flush()


def _pack(token: np.ndarray, cls: np.ndarray, n: np.ndarray, l: np.ndarray, base: np.ndarray, pos: np.ndarray) -> bytes:
    """Rows as columns: counts, 47 bits of each token, in its order, above a bit for base, place in its set, as far as 16 bits
    tell, number of each row's class; then name, n and l of each class."""
    low = (token << np.uint64(1) | base).view(np.uint8).reshape(-1, 8)[:, :6]
    names, first, number = np.unique(cls, return_index=True, return_inverse=True)
    width = "<u2" if len(names) < 1 << 16 else "<u4"
    sizes = np.array([len(token), len(names)], "<u8")
    place = np.minimum(pos, (1 << 16) - 1).astype("<u2")
    columns = (sizes, low, place, number.astype(width), names, n[first].astype("<i4"), l[first].astype("<i4"))
    return b"".join(c.tobytes() for c in columns)


def _unpack(blob: bytes) -> tuple[np.ndarray, ...]:
    k, m = np.frombuffer(blob, "<u8", 2).tolist()
    low = np.zeros((k, 8), np.uint8)
    low[:, :6] = np.frombuffer(blob, np.uint8, 6 * k, 16).reshape(k, 6)
    width, at = (2 if m < 1 << 16 else 4), 16 + 6 * k
    place = np.frombuffer(blob, "<u2", k, at)
    at += 2 * k
    number = np.frombuffer(blob, f"<u{width}", k, at)
    at += width * k
    names = np.frombuffer(blob, "<u8", m, at)
    at += 8 * m
    n, l = np.frombuffer(blob, "<i4", m, at), np.frombuffer(blob, "<i4", m, at + 4 * m)
    return low.view("<u8").ravel(), names[number], place, names, n, l


def _group(blobs: list[bytes]) -> pa.RecordBatch | None:
    """Groups of classes that share shingles of one bucket; groups of the same classes are one, with how often it came."""
    token, cls, pos, names, n, l = (np.concatenate(x) for x in zip(*map(_unpack, blobs), strict=True))
    at = np.argsort(token, kind="stable")
    base, token, cls, pos = (token[at] & np.uint64(1)).astype(bool), token[at] >> np.uint64(1), cls[at], pos[at]
    new = np.concatenate(([True], token[1:] != token[:-1]))
    run = np.cumsum(new) - 1
    many = np.bincount(run)[run] > 1
    token, cls, base, pos = token[many], cls[many], base[many], pos[many]
    if not len(token):
        return None
    at = np.lexsort((cls, token))
    token, cls, base, pos = token[at], cls[at], base[at], pos[at]
    own = np.concatenate(([True], (token[1:] != token[:-1]) | (cls[1:] != cls[:-1])))
    token, cls, base, pos = token[own], cls[own], base[own], pos[own]
    start = np.flatnonzero(np.concatenate(([True], token[1:] != token[:-1])))
    size = np.diff(np.append(start, len(token)))
    with np.errstate(over="ignore"):
        members = mix(np.add.reduceat(mix(cls), start) + size.astype(np.uint64))
    members, start, size = members[size > 1], start[size > 1], size[size > 1]
    if not len(members):
        return None
    # np.unique gives the first of equal groups: the one whose shingle comes first in the order, in all classes alike
    at = np.argsort(pos[start], kind="stable")
    members, start, size = members[at], start[at], size[at]
    g, first, times = np.unique(members, return_index=True, return_counts=True)
    start, size = start[first], size[first]
    rows = np.repeat(start - np.concatenate(([0], np.cumsum(size)[:-1])), size) + np.arange(size.sum())
    names, where = np.unique(names, return_index=True)
    c = cls[rows]
    of = where[np.searchsorted(names, c)]
    return pa.RecordBatch.from_arrays([pa.array(_as_long(np.repeat(g, size))), pa.array(_as_long(c)), pa.array(n[of]), pa.array(l[of]), pa.array(np.repeat(times, size).astype(np.int32)), pa.array(base[rows]), pa.array(pos[rows].astype(np.int32))], GROUP_NAMES)


def _groups(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Blobs come sorted by bucket; one bucket at a time is in memory. Rows of frequent shingles pass as they are."""
    held, bucket = [], None
    for batch in batches:
        plain = batch.filter(pc.is_null(batch.column("blob")))
        if plain.num_rows:
            zero = pa.array(np.zeros(plain.num_rows, np.int32))
            yield pa.RecordBatch.from_arrays([*[plain.column(c) for c in ("g", "cls", "n", "l")], zero, plain.column("base"), plain.column("pos")], GROUP_NAMES)
        batch = batch.filter(pc.is_valid(batch.column("blob")))
        for b, blob in zip(batch.column("bucket").to_pylist(), batch.column("blob"), strict=True):
            if b != bucket and held:
                if (found := _group(held)) is not None:
                    yield found
                held = []
            bucket = b
            held.append(blob.as_py())
    if held and (found := _group(held)) is not None:
        yield found
    release_memory()


def _named_sets(batches: Iterable[pa.RecordBatch], order: Order) -> Iterator[pa.RecordBatch]:
    seen: set[int] = set()
    for _, values, bounds, one, two in _sets(batches):
        cls = order.name(one, two)
        got = [i for i, c in enumerate(cls.tolist()) if bounds[i + 1] > bounds[i] and not (c in seen or seen.add(c))]
        if got:
            shingles = pa.array([values[bounds[i] : bounds[i + 1]].tobytes() for i in got], pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(_as_long(cls[got])), shingles], ["cls", "shingles"])
        if len(seen) > 1_000_000:
            seen.clear()


def _verify(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        links = np.zeros(batch.num_rows, bool)
        for i, (x, y) in enumerate(zip(batch.column("x"), batch.column("y"), strict=True)):
            x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
            small, large = (x, y) if len(x) < len(y) else (y, x)
            at = np.minimum(np.searchsorted(large, small), len(large) - 1)
            both = int((large[at] == small).sum())
            links[i] = 100 * both >= SHARE * (len(x) + len(y) - both)
        if links.any():
            yield batch.select(["a", "b"]).filter(pa.array(links))
    release_memory()


def _text_hash() -> Column:
    return F.xxhash64(text_or_empty())


class Join:
    """The join of one table of texts: docs (doc_id, text). Equal input gives equal classes, so passes can be repeated.

    Passes of Python begin on small heaps: what the joins before them have left there would stand beside Python's memory.
    """

    def __init__(self, docs: DataFrame, folder: str | None = None):
        self.docs, self.spark = docs.select("doc_id", "text"), docs.sparkSession
        self.folder = folder or shared_folder(self.spark, "jaccard_join")

    def classes(self) -> DataFrame:
        """doc_id, cls (null without words), n per row; sets up the order of shingles."""
        shrink_heaps(self.spark)
        scan = written(self.docs.withColumn("th", _text_hash()).mapInArrow(_scan, SCAN), self.folder, "scan")
        rows = scan.filter("token IS NULL").select("doc_id", "th", "cls", "check", "n", "prefix", *[f"b{i}" for i in range(BITMAP)])
        clash = [r.cls for r in rows.filter("n > 0").groupBy("cls").agg(F.min("check").alias("a"), F.max("check").alias("b")).filter("a <> b").select("cls").limit(MOST_CLASHES + 1).collect()]
        if len(clash) > MOST_CLASHES:
            raise ValueError("more clashing classes than 64-bit hashes can give")
        total = rows.groupBy("cls").agg(F.max("prefix").alias("p")).agg(F.sum("p")).first()[0] or 0
        self.n_buckets = 1 << max(0, int(np.ceil(np.log2(max(1, total / BUCKET_ROWS)))))
        least = max(LEAST_FREQUENT, total // MOST_FREQUENT)
        often = scan.filter("token IS NOT NULL").groupBy("token").agg(F.sum("df").alias("df")).filter(F.col("df") >= least).orderBy(F.col("df").desc(), "token").limit(MOST_FREQUENT).toArrow()
        as_unsigned = lambda c: often.column(c).combine_chunks().to_numpy(zero_copy_only=False).astype(np.int64)
        self.order = Order(as_unsigned("token").view(np.uint64), as_unsigned("df"), np.array(clash, np.int64).view(np.uint64))
        cls = F.when(F.col("cls").isin(clash), F.col("check")).otherwise(F.col("cls")) if clash else F.col("cls")
        return rows.select("doc_id", "th", F.when(F.col("n") > 0, cls).alias("cls"), "n", *[f"b{i}" for i in range(BITMAP)])

    def groups(self) -> DataFrame:
        """g, cls, n, l, times, base, pos: classes that share the shingles which g stands for, so many times.

        base tells whether the first of them is in the class's prefix for l = 1, pos how many shingles of the class come
        before it. Two sets that link share such a shingle, so pairs are made at those alone and counted at all.
        """
        shrink_heaps(self.spark)
        order, n_buckets = self.spark.sparkContext.broadcast(self.order), self.n_buckets
        made = self.docs.mapInArrow(lambda b: _prefixes(b, order.value, n_buckets), "bucket int, blob binary, g long, cls long, n int, l int, base boolean, pos int")
        parts = max(n_partitions(self.spark), n_buckets)
        found = made.repartition(parts, "bucket").sortWithinPartitions("bucket").mapInArrow(_groups, GROUPS)
        # a frequent shingle comes with times 0 from each task that met the class; equal groups of several buckets add up
        once = found.groupBy("g", "cls").agg(F.first("n").alias("n"), F.first("l").alias("l"), F.greatest(F.sum("times"), F.lit(1)).alias("times"), F.max("base").alias("base"), F.min("pos").alias("pos"))
        return written(once, self.folder, "groups")

    def sets(self, classes: DataFrame, rows: DataFrame, name: str) -> DataFrame:
        """cls, shingles of classes, and of a few others. Only texts whose hash may be that of a class's first text are read."""
        shrink_heaps(self.spark)
        order = self.spark.sparkContext.broadcast(self.order)
        firsts = rows.join(classes, "cls", "left_semi").groupBy("cls").agg(F.min("th").alias("key"))
        texts = possibly(self.docs, _text_hash(), firsts)
        found = texts.mapInArrow(lambda b: _named_sets(b, order.value), "cls long, shingles binary")
        return written(found.groupBy("cls").agg(F.first("shingles").alias("shingles")), self.folder, name)

    def links(self, pairs: DataFrame, sets: DataFrame, name: str) -> DataFrame:
        """Those of pairs (a, b) that link."""
        shrink_heaps(self.spark)
        side = lambda key, out: sets.select(F.col("cls").alias(key), F.col("shingles").alias(out))
        full = pairs.join(side("a", "x"), "a").join(side("b", "y"), "b")
        return written(full.select("a", "b", "x", "y").mapInArrow(_verify, "a long, b long"), self.folder, name)

    def components(self) -> DataFrame:
        """One row per row of docs: doc_id, n_shingles, component_id."""
        rows = self.classes()
        groups = self.groups()
        drop_shuffle_files(self.spark)
        members = written(groups.select("cls").distinct(), self.folder, "members")
        labels = members.select(F.col("cls").alias("node"), F.col("cls").alias("comp"))
        tried = sets = None
        for turn in range(ROUNDS + 1):
            pairs = self._candidates(groups, labels, tried, turn) if turn < ROUNDS else self._rest(groups, labels, tried, rows)
            pairs = written(pairs, self.folder, f"pairs{turn}")
            drop_shuffle_files(self.spark)
            if pairs.isEmpty():
                if turn == ROUNDS:
                    break
                continue
            ends = pairs.select(F.explode(F.array("a", "b")).alias("cls")).distinct()
            new = ends if sets is None else ends.join(sets.select("cls"), "cls", "left_anti")
            if sets is None or not new.isEmpty():
                more = self.sets(new, rows, f"sets{turn}")
                sets = more if sets is None else sets.unionByName(more.join(sets.select("cls"), "cls", "left_anti"))
                drop_shuffle_files(self.spark)
            links = self.links(pairs, sets, f"links{turn}")
            drop_shuffle_files(self.spark)
            labels = merge_components(labels, links, self.folder, f"merge{turn}")
            tried = pairs if tried is None else tried.unionByName(pairs)
            drop_shuffle_files(self.spark)
        least = rows.filter("cls IS NOT NULL").groupBy("cls").agg(F.min("doc_id").alias("least"))
        named = least.join(labels.withColumnRenamed("node", "cls"), "cls", "left").select("cls", F.coalesce("comp", "cls").alias("comp"), "least")
        ids = named.groupBy("comp").agg(F.min("least").alias("component_id"))
        by_class = written(named.join(ids, "comp").select("cls", "component_id"), self.folder, "by_class")
        return rows.join(by_class, "cls", "left").select("doc_id", F.col("n").cast("long").alias("n_shingles"), F.when(F.col("cls").isNull(), F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"))

    def _candidates(self, groups: DataFrame, labels: DataFrame, tried: DataFrame | None, turn: int) -> DataFrame:
        """For each class some candidates in other components: of the heads of its groups those that head most of them.

        A group has HEADS heads, the least classes by as many hash orders, other ones each round. Pairs then count all that
        they share, and those below l go. Large groups so give each member a few candidates, small ones every pair.
        """
        placed = groups.filter("base").join(labels.select(F.col("node").alias("cls"), "comp"), "cls")
        orders = [F.min_by(F.struct("cls", "comp", "n", "pos"), F.xxhash64("cls", F.lit(turn * HEADS + i))) for i in range(HEADS)]
        heads = placed.groupBy("g").agg(F.array_distinct(F.array(*orders)).alias("heads"), F.min("comp").alias("low"), F.max("comp").alias("high")).filter("low <> high")
        others = F.filter("heads", lambda h: h["comp"] != F.col("comp"))
        met = placed.alias("x").join(heads, "g").select("x.*", F.explode(others).alias("y"))
        headed = met.filter(F.expr(_may_link("", "y."))).select("cls", "times", F.col("y").alias("h")).groupBy("cls", F.col("h.cls").alias("other")).agg(F.sum("times").alias("times"))
        rank = F.row_number().over(Window.partitionBy("cls").orderBy(F.col("times").desc(), "other"))
        pairs = headed.withColumn("r", rank).filter(F.col("r") <= HEADS).select(F.least("cls", "other").alias("a"), F.greatest("cls", "other").alias("b")).distinct()
        pairs = pairs if tried is None else pairs.join(tried, ["a", "b"], "left_anti")
        return self._counted(pairs, groups)

    def _counted(self, pairs: DataFrame, groups: DataFrame) -> DataFrame:
        """Those of pairs that share in their prefixes what a link needs."""
        x, y = (groups.select("g", F.col("cls").alias(key), F.struct("n", "l", "times").alias(tag)) for key, tag in (("a", "x"), ("b", "y")))
        both = pairs.join(x, "a").join(y, ["g", "b"])
        counted = both.groupBy("a", "b").agg(F.sum("x.times").alias("shared"), F.first(F.expr(_overlap_needed("x", "y"))).alias("need"), F.first(F.expr("least(x.n, y.n)")).alias("small"), F.first(F.expr("greatest(x.n, y.n)")).alias("large"))
        return counted.filter(f"shared >= need AND 100 * small >= {SHARE} * large").select("a", "b")

    def _rest(self, groups: DataFrame, labels: DataFrame, tried: DataFrame | None, rows: DataFrame) -> DataFrame:
        """Every candidate pair between two components, made where the first shingle that they share may be.

        Copies with many edits of their own share none before these, so groups of a frequent shingle do not pair them. In
        large groups the sets' bitmaps must leave room for a link, too.
        """
        placed = groups.filter("base").join(labels.select(F.col("node").alias("cls"), "comp"), "cls")
        mixed = placed.groupBy("g").agg(F.min("comp").alias("low"), F.max("comp").alias("high"), F.count(F.lit(1)).alias("d")).filter("low <> high").select("g", "d")
        placed = written(placed.join(mixed, "g").select("g", "cls", "n", "pos", "comp", "d"), self.folder, "mixed")
        drop_shuffle_files(self.spark)
        apart = f"x.g = y.g AND x.cls < y.cls AND x.comp <> y.comp AND {_may_link('x.', 'y.')}"
        few = placed.filter(F.col("d") <= LARGE)
        pairs = few.alias("x").join(few.alias("y"), F.expr(apart)).select(F.col("x.cls").alias("a"), F.col("y.cls").alias("b"))
        bits = [f"b{i}" for i in range(BITMAP)]
        many = placed.filter(F.col("d") > LARGE)
        maps = rows.join(many.select("cls").distinct(), "cls", "left_semi").groupBy("cls").agg(*[F.first(b).alias(b) for b in bits]).withColumn("bits", F.expr(" + ".join(f"bit_count({b})" for b in bits)))
        many = many.join(maps, "cls")
        # of a set's n shingles those whose bit the other lacks are lost: at most n - bits + common bits are shared
        common = " + ".join(f"bit_count(x.{b} & y.{b})" for b in bits)
        least = lambda s, t: f"{SHARE} * {t}.n - 100 * {s}.n + {SHARE + 100} * {s}.bits"
        room = f"{SHARE + 100} * ({common}) >= greatest({least('x', 'y')}, {least('y', 'x')})"
        pairs = pairs.unionByName(many.alias("x").join(many.alias("y"), F.expr(f"{apart} AND {room}")).select(F.col("x.cls").alias("a"), F.col("y.cls").alias("b"))).distinct()
        pairs = pairs if tried is None else pairs.join(tried, ["a", "b"], "left_anti")
        pairs = written(pairs, self.folder, "rest")
        drop_shuffle_files(self.spark)
        return self._counted(pairs, groups)


def near_duplicates(docs: DataFrame, folder: str | None = None) -> DataFrame:
    """doc_id, n_shingles, component_id of each row of docs (doc_id, text).

    Null, empty and blank texts have no shingles and are their own component. Rows that repeat a text or an id are rows of
    one class. The component id is the least id that is not null; other columns are not read. No rows give no rows.
    """
    return Join(docs, folder).components()


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: of each component one row stays, and every row without words.

    The row that stays has the least id; null ids come last, and of rows with one id the least hash of the text comes first.
    """
    folder = shared_folder(spark, "near_dedup")
    keyed = written(docs.withColumn("row_key", F.monotonically_increasing_id()), folder, "keyed")
    found = near_duplicates(keyed.select(F.col("row_key").alias("doc_id"), "text")).select(F.col("doc_id").alias("row_key"), F.col("component_id").alias("comp"))
    ranks = keyed.select("row_key", F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", F.xxhash64("text").alias("h"), "row_key").alias("r"))
    stay = found.join(ranks, "row_key").groupBy("comp").agg(F.min("r").alias("r")).select("r.row_key")
    return keyed.join(stay, "row_key", "left_semi").select(*docs.columns)


def op10_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """near_duplicates() of all documents."""
    return near_duplicates(load(spark, sf_dir, "documents"))
