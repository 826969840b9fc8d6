"""Quality by the perplexity of an interpolated modified Kneser-Ney model of trusted text.

The model's symbols are bytes, its order is 6, and it keeps every n-gram of the trusted texts, so that it grows with them.
Counts are made per task, summed in shards by n-gram, and joined with the totals of their contexts and with the lower order's
probabilities. To score, the contexts that came most often, a set of bounded size, are sent to every task with all that
follows them; with a context its shorter ones are always sent. Where a longer context may be known beyond those, the place
is written as a query, and queries are joined with the shards of the other contexts, one length after another. A text is
rejected if its perplexity is above a quantile of the trusted texts of its language that were not fitted on.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType, LongType, StringType, StructField, StructType

from .common import PIECE_BITS, bitmap, claim_memory, drop_shuffle_files, load, possibly, release_memory, shared_folder, sliced, string_buffers, written

ORDER, LINE = 6, 10
#: Bytes of text that are worked on at once; n-grams of one task that are held before equal ones are added up.
BATCH_BYTES, MOST_HELD = 1 << 20, 1 << 20
#: Bound on the n-grams and contexts that are sent to every task, 12 bytes each.
MOST_SENT = 1 << 21
#: Slots of a task's memory of costs; bits of the filter of contexts that are not sent.
SLOTS, FILTER_BITS = 1 << 20, 1 << 26
QUANTILE = 0.99
#: Of the trusted texts one in HELD is not fitted on but sets thresholds: texts that a model has seen score too well. The
#: tail above a language's median is a mean of its own and that of all languages, which counts as PRIOR texts.
HELD, PRIOR = 5, 200


def windows(data: np.ndarray, offsets: np.ndarray, low: int, high: int) -> np.ndarray:
    """The last ORDER bytes up to each of the bytes low to high, as one number; a text begins as after line feeds."""
    back = ORDER - 1
    seg = np.full(high - low + back, LINE, np.uint8)
    have = min(back, low)
    seg[back - have :] = data[low - have : high]
    starts = offsets[:-1][np.diff(offsets) > 0]
    starts = starts[np.searchsorted(starts, low - back) : np.searchsorted(starts, high)]
    out = np.zeros(high - low, np.uint64)
    for k in range(back, -1, -1):
        c = seg[back - k : len(seg) - k]
        if k:
            early = (starts[:, None] + np.arange(k)).ravel() - low
            early = early[(early >= 0) & (early < len(c))]
            if len(early):
                c = c.copy()
                c[early] = LINE
        out <<= np.uint64(8)
        out |= c
    return out


def _pieces(batches: Iterable[pa.RecordBatch]) -> Iterator[tuple]:
    """(batch, bytes, offsets, places): batches of about BATCH_BYTES, and where to cut those that one long text makes."""
    for batch in sliced(batches, "text", BATCH_BYTES):
        data, offsets = string_buffers(batch.column("text"))
        yield batch, data, offsets, [(low, min(len(data), low + 2 * BATCH_BYTES)) for low in range(0, len(data), 2 * BATCH_BYTES)]


def _count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    claim_memory("quality")
    held: list[tuple[np.ndarray, np.ndarray]] = []

    def merged() -> tuple[np.ndarray, np.ndarray]:
        at, where = np.unique(np.concatenate([h[0] for h in held]), return_inverse=True)
        return at, np.bincount(where, weights=np.concatenate([h[1] for h in held])).astype(np.int64)

    def rows(at: np.ndarray, n: np.ndarray) -> Iterator[pa.RecordBatch]:
        for low in range(0, len(at), 1 << 17):
            s = slice(low, low + (1 << 17))
            yield pa.RecordBatch.from_arrays([pa.array(at[s].view(np.int64)), pa.array(n[s])], ["g", "c"])

    for _, data, offsets, places in _pieces(batches):
        held += [np.unique(windows(data, offsets, low, high), return_counts=True) for low, high in places]
        if sum(len(h[0]) for h in held) > MOST_HELD:
            held = [merged()]
            if len(held[0][0]) > MOST_HELD // 2:
                yield from rows(*held.pop())
    if held:
        yield from rows(*merged())
    held = []
    release_memory()


def discounts(counts: DataFrame) -> tuple[float, float, float]:
    """Modified Kneser-Ney discounts of counts 1, 2 and more, from how many n-grams have counts 1 to 4."""
    r = counts.agg(*[F.count_if(F.col("c") == k) for k in (1, 2, 3, 4)]).first()
    n1, n2, n3, n4 = (float(x or 0) for x in r)
    if not n1 or not n2:
        return 0.5, 0.5, 0.5
    y = n1 / (n1 + 2 * n2)
    out = [1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2, 3 - 4 * y * n4 / n3 if n3 else 0.0]
    return tuple(min(max(x, 0.05), k - 0.05) for k, x in zip((1, 2, 3), out, strict=True))


def _discount(d: tuple[float, float, float]) -> Column:
    return F.when(F.col("c") == 1, d[0]).when(F.col("c") == 2, d[1]).otherwise(d[2])


def _last(c: Column, n: int) -> Column:
    """The last n bytes of a packed number."""
    return c.bitwiseAND((1 << 8 * n) - 1)


def _next_order(counts: DataFrame, lower: DataFrame | None, order: int, folder: str) -> DataFrame:
    """g, h, p, back: probabilities of seen n-grams of an order, joined from shards of counts, contexts and the order below.

    A context has 256 followers at most, and an n-gram 256 extensions, so no key of these joins is hot.
    """
    d = discounts(counts)
    seen = counts.withColumn("h", F.shiftright("g", 8))
    contexts = seen.groupBy("h").agg(F.sum("c").alias("total"), F.sum(_discount(d)).alias("mass"))
    rows = seen.join(contexts, "h").withColumn("back", F.col("mass") / F.col("total"))
    own = F.greatest(F.col("c") - _discount(d), F.lit(0.0)) / F.col("total")
    if lower is None:
        return written(rows.select("g", "h", "back", (own + F.col("back") / 256).alias("p")), folder, f"order{order}")
    rows = rows.withColumn("t", _last(F.col("g"), order - 1))
    joined = rows.join(lower.select(F.col("g").alias("t"), F.col("p").alias("q")), "t")
    return written(joined.select("g", "h", "back", (own + F.col("back") * F.col("q")).alias("p")), folder, f"order{order}")


def train(trusted: DataFrame, folder: str) -> dict[int, DataFrame]:
    """Per order 1 to ORDER its seen n-grams (g, h, back, p), g packed and h its context, fitted on trusted (text)."""
    counted = trusted.select("text").mapInArrow(_count, "g long, c long").groupBy("g").agg(F.sum("c").alias("c"))
    tables = {ORDER: written(counted, folder, "counts")}
    drop_shuffle_files(trusted.sparkSession)
    for order in range(ORDER - 1, 0, -1):  # an n-gram of lower order counts how many symbols it was seen after
        suffix = _last(F.col("g"), order)
        tables[order] = written(tables[order + 1].groupBy(suffix.alias("g")).agg(F.count(F.lit(1)).alias("c")), folder, f"types{order}")
    lower, out = None, {}
    for order in range(1, ORDER + 1):
        lower = out[order] = _next_order(tables[order], lower, order, folder)
    return out


def tagged(n: int, packed: np.ndarray) -> np.ndarray:
    """A key for n packed bytes, told apart from other lengths."""
    return packed | np.uint64(n << 56)


class Model:
    """What every task gets: sorted keys and costs, in nats, of n-grams and contexts, and the filter of other contexts."""

    def __init__(self, grams: tuple[np.ndarray, np.ndarray], contexts: tuple[np.ndarray, np.ndarray], other: np.ndarray):
        (self.grams, self.cost), (self.contexts, self.back), self.other = grams, contexts, other

    def __len__(self) -> int:
        return len(self.grams)

    @staticmethod
    def _find(keys: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = np.minimum(np.searchsorted(keys, x), len(keys) - 1)
        return at, keys[at] == x

    def costs(self, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(cost, level) of windows: level is the length from which a context that was not sent may be known, else 0."""
        level = np.zeros(len(w), np.int8)
        at, seen = self._find(self.grams, tagged(1, w & np.uint64(255)))
        cost = np.where(seen, self.cost[at], self.back[0] + np.float32(np.log(256))).astype(np.float64)
        alive = np.arange(len(w))
        for i in range(1, ORDER):
            key = tagged(i, w[alive] >> np.uint64(8) & np.uint64((1 << 8 * i) - 1))
            at, sent = self._find(self.contexts, key)
            bit = key[~sent] % np.uint64(FILTER_BITS - 1)
            maybe = self.other[(bit >> np.uint64(3)).astype(np.int64)] >> (bit & np.uint64(7)).astype(np.uint8) & 1
            level[alive[~sent]] = i * maybe
            alive, at = alive[sent], at[sent]
            if not len(alive):
                break
            cost[alive] += self.back[at]
            at, seen = self._find(self.grams, tagged(i + 1, w[alive] & np.uint64((1 << 8 * (i + 1)) - 1)))
            cost[alive[seen]] = self.cost[at[seen]]
        return cost, level


def shared_out(orders: dict[int, DataFrame], folder: str) -> tuple[Model | None, dict[int, DataFrame]]:
    """(model that is sent, per length of context the others: h, back and map of followers to p)."""
    counts = orders[ORDER].sparkSession.read.parquet(f"{folder}/counts")
    h = F.shiftright("g", 8)
    keys = F.explode(F.array(*[_last(h, i).bitwiseOR(F.lit(i << 56).cast("long")) for i in range(1, ORDER)]))
    totals = counts.select("c", keys.alias("key")).groupBy("key").agg(F.sum("c").alias("total"))
    each = None
    for order in range(2, ORDER + 1):
        key = F.col("h").bitwiseOR(F.lit((order - 1) << 56).cast("long"))
        one = orders[order].groupBy(key.alias("key")).agg(F.first("back").alias("back"), F.count(F.lit(1)).alias("n"))
        each = one if each is None else each.unionByName(one)
    contexts = written(each.join(totals, "key"), folder, "contexts")
    steps = F.floor(8 * F.log2("total")).cast("int")  # some hundred rows at most
    sizes = contexts.groupBy(steps.alias("e")).agg(F.sum(F.col("n") + 1).alias("n"), F.min("total").alias("total")).collect()
    least, room = 1 << 62, MOST_SENT  # the least total that is sent; a context comes no less often than longer ones with it
    for r in sorted(sizes, key=lambda r: -r.e):
        room -= r.n
        if room < 0:
            break
        least = r.total
    first = orders[1].select("g", "p", "back").collect()  # 256 rows at most
    if not first:
        return None, {}
    sent = contexts.filter(F.col("total") >= least)
    grams, others = None, {}
    for order in range(2, ORDER + 1):
        rows = orders[order].withColumn("key", F.col("h").bitwiseOR(F.lit((order - 1) << 56).cast("long")))
        one = rows.join(sent.select("key"), "key", "left_semi").select(F.col("g").bitwiseOR(F.lit(order << 56).cast("long")).alias("g"), "p")
        grams = one if grams is None else grams.unionByName(one)
        if least > 1:
            rest = rows.join(contexts.filter(F.col("total") < least).select("key"), "key", "left_semi")
            w = F.struct(_last(F.col("g"), 1).cast("int").alias("w"), "p")
            others[order - 1] = written(rest.groupBy("h").agg(F.first("back").alias("back"), F.map_from_entries(F.collect_list(w)).alias("p")), folder, f"others{order - 1}")
    got = written(grams, folder, "sent").toArrow()  # MOST_SENT rows at most
    known = sent.select("key", "back").toArrow()

    def by_key(keys: np.ndarray, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = np.argsort(keys)
        return keys[at], -np.log(values[at]).astype(np.float32)

    column = lambda t, c: t.column(c).to_numpy()
    one = np.array([r.g for r in first], np.int64) | (1 << 56)
    gram_keys = np.concatenate([one, column(got, "g")]).view(np.uint64)
    grams = by_key(gram_keys, np.concatenate([[r.p for r in first], column(got, "p")]))
    # the empty context has key 0, before all others
    backs = by_key(np.concatenate([[0], column(known, "key")]).astype(np.int64).view(np.uint64), np.concatenate([[first[0].back], column(known, "back")]))
    other = np.zeros(FILTER_BITS // 8, np.uint8)
    if others:
        for r in bitmap(contexts.filter(F.col("total") < least), F.pmod("key", F.lit(FILTER_BITS - 1))).collect():
            other[r.k * PIECE_BITS // 8 : (r.k + 1) * PIECE_BITS // 8] = np.frombuffer(bytes(r.bits), np.uint8)
    return Model(grams, backs, other), others


class _Memory:
    """Costs and levels of windows that were met before, in as many slots."""

    def __init__(self, model: Model):
        self.model = model
        self.keys = np.full(SLOTS, ~np.uint64(0), np.uint64)
        self.cost, self.level = np.zeros(SLOTS, np.float32), np.zeros(SLOTS, np.int8)
        self.shift = np.uint64(64 - SLOTS.bit_length() + 1)

    def costs(self, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        with np.errstate(over="ignore"):
            slot = ((w ^ (w >> np.uint64(23))) * np.uint64(0x9E3779B97F4A7C15) >> self.shift).astype(np.int32)
        cost, level = self.cost[slot], self.level[slot]
        miss = np.flatnonzero(self.keys[slot] != w)
        if len(miss):
            new, where, back = np.unique(w[miss], return_index=True, return_inverse=True)
            c, v = self.model.costs(new)
            cost[miss], level[miss] = c[back], v[back]
            at = slot[miss[where]]
            at, pick = np.unique(at, return_index=True)
            self.keys[at], self.cost[at], self.level[at] = new[pick], c[pick], v[pick]
        return cost, level


def _carried(docs: DataFrame, columns: list[str]) -> StructType:
    kept = StructType([docs.schema[c] for c in columns])
    kinds = (("row", LongType()), ("lang", StringType()), ("n", LongType()), ("nll", DoubleType()), ("level", IntegerType()), ("g", LongType()), ("times", LongType()))
    return StructType([*[StructField(k, t) for k, t in kinds], StructField("doc", kept)])


def _score(batches: Iterable[pa.RecordBatch], model: Model, columns: list[str]) -> Iterator[pa.RecordBatch]:
    """A row per text with its cost, level 1 if queries may change it; and rows of queries, whose cost and level are a window's."""
    from pyspark import TaskContext

    claim_memory("quality")
    memory, task, done = _Memory(model), TaskContext.get(), 0
    base = (task.partitionId() if task else 0) << 40
    names = ["row", "lang", "n", "nll", "level", "g", "times", "doc"]
    for batch, data, offsets, places in _pieces(batches):
        k, kept = batch.num_rows, [batch.schema.field(c) for c in columns]
        nll, asked = np.zeros(k), np.zeros(k, bool)
        for low, high in places:
            w = windows(data, offsets, low, high)
            cost, level = memory.costs(w)
            run = np.concatenate(([0.0], np.cumsum(cost, dtype=np.float64)))
            cut = np.clip(offsets, low, high) - low
            nll += run[cut[1:]] - run[cut[:-1]]
            q = np.flatnonzero(level)
            if len(q):
                text = np.searchsorted(offsets, q + low, side="right") - 1
                asked[text] = True
                order = np.lexsort((w[q], text))
                text, q = text[order], q[order]
                first = np.flatnonzero(np.concatenate(([True], (text[1:] != text[:-1]) | (w[q][1:] != w[q][:-1]))))
                times, q, text = np.diff(np.append(first, len(q))), q[first], text[first]
                none = pa.nulls(len(q), pa.string())
                yield pa.RecordBatch.from_arrays([pa.array(base + done + text), none, none.cast(pa.int64()), pa.array(cost[q].astype(np.float64)), pa.array(level[q].astype(np.int32)), pa.array(w[q].view(np.int64)), pa.array(times), pa.nulls(len(q), pa.struct(kept))], names)
        doc = pa.StructArray.from_arrays([batch.column(c) for c in columns], fields=kept)
        none = pa.nulls(k, pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array(base + done + np.arange(k)), batch.column("lang").cast(pa.string()), pa.array(np.diff(offsets)), pa.array(nll), pa.array(asked.astype(np.int32)), none, none, doc], names)
        done += k
    release_memory()


def _resolved(queries: DataFrame, others: dict[int, DataFrame], folder: str) -> DataFrame:
    """row, more: what the contexts that were not sent add to each text's cost."""
    now = queries.select("row", "g", "times", "level", F.col("nll").alias("was"), F.col("nll").alias("cost"))
    done = None
    for i in range(1, ORDER):
        here = now.filter(F.col("level") == i).withColumn("h", _last(F.shiftright("g", 8), i))
        found = here.join(others[i].select("h", "back", "p"), "h", "left")
        p = F.try_element_at("p", _last(F.col("g"), 1).cast("int"))
        cost = F.when(F.col("back").isNull(), F.col("cost")).otherwise(F.coalesce(-F.ln(p), F.col("cost") - F.ln("back")))
        level = F.when(F.col("back").isNull(), F.lit(ORDER)).otherwise(F.lit(i + 1))
        step = written(found.select("row", "g", "times", level.alias("level"), "was", cost.alias("cost")), folder, f"level{i}")
        ended = step.filter(F.col("level") == ORDER)
        done = ended if done is None else done.unionByName(ended)
        if i < ORDER - 1:
            now = queries.select("row", "g", "times", "level", F.col("nll").alias("was"), F.col("nll").alias("cost")).filter(F.col("level") > i).unionByName(step.filter(F.col("level") < ORDER))
    return done.groupBy("row").agg(F.sum(F.col("times") * (F.col("cost") - F.col("was"))).alias("more"))


def score(docs: DataFrame, model: Model, others: dict[int, DataFrame], folder: str, columns: list[str]) -> DataFrame:
    """doc (a struct of columns), row, lang, n_symbols, perplexity (null for an empty text) of each row of docs."""
    spark = docs.sparkSession
    schema = _carried(docs, columns)
    sent = spark.sparkContext.broadcast(model)
    rows = docs.select(*dict.fromkeys([*columns, "lang", "text"])).mapInArrow(lambda b: _score(b, sent.value, columns), schema)
    rows = written(rows, folder, "scores")
    sent.unpersist()
    whole = rows.filter("g IS NULL").select("doc", "row", "lang", "n", "nll", "level")
    if others:
        more = written(_resolved(rows.filter("g IS NOT NULL"), others, folder), folder, "more")
        drop_shuffle_files(spark)
        mended = whole.filter("level = 1").join(more, "row", "left").withColumn("nll", F.col("nll") + F.coalesce("more", F.lit(0.0))).drop("more")
        whole = whole.filter("level = 0").unionByName(mended.select(*whole.columns))
    return whole.select("doc", "row", "lang", F.col("n").alias("n_symbols"), F.exp(F.col("nll") / F.nullif("n", F.lit(0))).alias("perplexity"))


def trusted_ids(labels: DataFrame) -> DataFrame:
    """doc_id of all trusted texts: labelled good and not toxic."""
    return labels.filter("quality = 1 AND coalesce(toxic, 0) = 0 AND doc_id IS NOT NULL").select("doc_id").distinct()


def those(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """Rows of docs with these ids, joined by shuffle since the list of ids grows with the input; most other texts stay."""
    near = possibly(docs, F.col("doc_id").cast("long"), ids.select(F.col("doc_id").cast("long").alias("key")))
    return near.join(ids.select("doc_id").hint("merge"), "doc_id", "left_semi")


def limit_of(n: int, median: float, own: float, ratio: float) -> float:
    """The quantile of a language with n held texts: its median times the geometric mean of its tail and the common one."""
    return median * (own / median) ** (n / (n + PRIOR)) * ratio ** (PRIOR / (n + PRIOR))


def fit(docs: DataFrame, labels: DataFrame, folder: str, quantile: float, columns: list[str]) -> tuple[DataFrame, dict, float | None]:
    """(scores of all docs, threshold by language, threshold of other languages)."""
    ids = written(trusted_ids(labels).withColumn("held", F.pmod(F.xxhash64("doc_id", F.lit(1)), F.lit(HELD)) == 0), folder, "trusted")
    model, others = shared_out(train(those(docs.select("doc_id", "text"), ids.filter("NOT held").select("doc_id")), folder), folder)
    drop_shuffle_files(docs.sparkSession)
    if model is None:
        empty = docs.select(F.struct(*columns).alias("doc"), F.lit(0).cast("long").alias("row"), "lang", F.octet_length(F.coalesce("text", F.lit(""))).cast("long").alias("n_symbols"))
        return empty.withColumn("perplexity", F.lit(None).cast("double")), {}, None
    scores = score(docs, model, others, folder, columns)
    known = scores.select(F.col("doc.doc_id").alias("doc_id"), "lang", "perplexity").filter("perplexity IS NOT NULL")
    known = written(known.join(ids.filter("held").select("doc_id").hint("merge"), "doc_id", "left_semi"), folder, "known")
    tail = lambda c: F.percentile_approx(c, quantile, 10_000)
    own = known.groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.percentile_approx("perplexity", 0.5, 10_000).alias("median"), tail("perplexity").alias("own"))
    own = written(own, folder, "by_language")  # a row per language
    ratio = known.alias("k").join(F.broadcast(own).alias("o"), F.expr("k.lang <=> o.lang")).agg(tail(F.col("perplexity") / F.col("median")).alias("r")).first().r
    limits = {r.lang: limit_of(r.n, r.median, r.own, ratio) for r in own.collect()}
    return scores, limits, known.agg(tail("perplexity").alias("t")).first().t


def _judged(scores: DataFrame, limits: dict, of_all: float | None) -> DataFrame:
    # a row per language, as literals: rows that the driver sends would go through Python workers, which then stay
    each = [F.struct(F.lit(k).cast("string").alias("lang"), F.lit(v).cast("double").alias("own")) for k, v in limits.items()]
    none = F.array().cast("array<struct<lang:string,own:double>>")
    by_lang = scores.sparkSession.range(1).select(F.inline(F.array(*each) if each else none))
    rows = scores.alias("s").join(F.broadcast(by_lang).alias("l"), F.expr("s.lang <=> l.lang"), "left")
    limit = F.coalesce("l.own", F.lit(of_all).cast("double"))
    kept = F.coalesce(F.col("perplexity") <= limit, F.lit(True))
    return rows.select("s.doc", "s.lang", "n_symbols", "perplexity", limit.alias("threshold"), kept.alias("kept"))


def classify(docs: DataFrame, labels: DataFrame, folder: str | None = None, quantile: float = QUANTILE) -> DataFrame:
    """doc_id, lang, n_symbols, perplexity, threshold, kept of each row of docs (doc_id, lang, text).

    The threshold of a language is the quantile of its held trusted texts' perplexities (limit_of); a language without any,
    and a null language that has none, take that of all. Null and empty texts have no perplexity and are kept, as is everything
    if nothing is trusted. Rows that repeat are scored alike; other columns are not read. No rows give no rows.
    """
    scores, limits, of_all = fit(docs, labels, folder or shared_folder(docs.sparkSession, "ngram_quality"), quantile, ["doc_id"])
    return _judged(scores, limits, of_all).select("doc.doc_id", "lang", "n_symbols", "perplexity", "threshold", "kept")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the rows that the classifier keeps, as they are.

    Null and empty texts stay, and so does everything where no text is trusted; repeated rows fare alike, and ties with the
    threshold stay. No rows give no rows.
    """
    scores, limits, of_all = fit(docs, load(spark, sf_dir, "labels"), shared_folder(spark, "ngram_quality"), QUANTILE, docs.columns)
    return _judged(scores, limits, of_all).filter("kept").select("doc.*")


def op9_ngram_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """classify() on all documents and labels."""
    return classify(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))
