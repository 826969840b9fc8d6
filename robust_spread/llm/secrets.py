"""Incremental secret scan over a blob ledger, in DataFrame functions only.

A history is rows of (path, text): every version of every path. A version's content is addressed by its SHA-256, and
the ledger remembers which (blob, rule version) pairs were scanned. Only unseen pairs are scanned, once for all paths
that share a blob; findings are joined back to the paths.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import drop_shuffle_files, load, shared_folder, text_or_empty, written

#: Kind, rule version, pattern, group that must be long enough, its least length; the order is that of kinds.
RULES = (
    ("assign", 1, r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    ("access", 1, r"AKIA[A-Z0-9]+", 0, 20),
    ("hex", 1, r"[0-9a-f]{24,}", 0, 24),
    ("pem", 1, r"-----BEGIN [A-Z ]*PRIVATE KEY-----", 0, 1),
    ("github", 1, r"gh[pousr]_[A-Za-z0-9]{36,}", 0, 40),
    ("slack", 1, r"xox[abprs]-[A-Za-z0-9-]{10,}", 0, 15),
    ("google", 1, r"AIza[A-Za-z0-9_-]{35}", 0, 39),
    ("jwt", 1, r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", 0, 30),
)
BASE = ("assign", "access", "hex")
FINDINGS = "blob string, kind string, rank int, start long, end long"


def rule_ids(rules: tuple = RULES) -> list[str]:
    return [f"{kind}@{version}" for kind, version, *_ in rules]


def _matches(text: Column, rule: tuple) -> Column:
    """array<struct<gap, full, held>> of one kind: code points before each match, in it, and in its decisive group.

    Spark returns matched strings without places; the text split at the same pattern gives what lies between them.
    """
    _, _, pattern, group, _ = rule
    full = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    held = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else full
    gaps = F.split(text, pattern, -1)
    lengths = F.transform(F.arrays_zip(F.slice(gaps, 1, F.size(full)).alias("gap"), full.alias("full"), held.alias("held")), lambda x: F.struct(F.char_length(x["gap"]).cast("long").alias("gap"), F.char_length(x["full"]).cast("long").alias("full"), F.char_length(x["held"]).alias("held")))
    return F.when(text.rlike(pattern), lengths)


def scan(blobs: DataFrame, rules: tuple = RULES) -> DataFrame:
    """Findings of blobs (blob, text, todo: array of rule ids): blob, kind, rank, start, end in code points, end exclusive."""
    text = F.col("text")
    parts = []
    for rank, rule in enumerate(rules):
        kind, version, *_ = rule
        parts.append(F.struct(F.lit(kind).alias("kind"), F.lit(rank).alias("rank"), F.lit(rule[4]).alias("least"), F.when(F.array_contains("todo", f"{kind}@{version}"), _matches(text, rule)).alias("m")))
    found = blobs.select("blob", F.explode(F.array(*parts)).alias("r")).select("blob", "r.kind", "r.rank", "r.least", F.posexplode("r.m").alias("n", "x"))
    before = Window.partitionBy("blob", "kind").orderBy("n").rowsBetween(Window.unboundedPreceding, 0)
    placed = found.select("blob", "kind", "rank", "least", F.col("x.held").alias("held"), F.col("x.full").alias("full"), F.sum(F.col("x.gap") + F.col("x.full")).over(before).alias("end"))
    return placed.filter("held >= least").select("blob", "kind", "rank", (F.col("end") - F.col("full")).alias("start"), "end")


def scan_history(history: DataFrame, ledger: str, rules: tuple = RULES, run: str = "0") -> DataFrame:
    """Scans what is new in history (path, text) and appends it to the ledger folder; returns history's (path, blob).

    ledger/seen holds (blob, todo) and ledger/findings the finds, one folder per run; a repeated run overwrites its own. A
    run's pairs count as seen only once its finds are written, so that a run lost before that is made up for by any later one.
    Null text is the empty blob. Rows that repeat a path and text are scanned once. An empty history adds nothing.
    """
    spark = history.sparkSession
    at = history.select("path", F.sha2(text_or_empty(), 256).alias("blob"))
    at = written(at, ledger, f"paths/run={run}")
    blobs = at.groupBy("blob").agg(F.min(F.struct(F.col("path").isNull().alias("z"), F.col("path"))).alias("p")).select("blob", F.col("p.path").alias("path"))
    every = F.array(*[F.lit(x) for x in rule_ids(rules)])
    seen = read_seen(spark, ledger, run).groupBy("blob").agg(F.array_distinct(F.flatten(F.collect_set("todo"))).alias("done"))
    todo = blobs.join(seen, "blob", "left").select("blob", "path", F.array_except(every, F.coalesce("done", F.array().cast("array<string>"))).alias("todo")).filter(F.size("todo") > 0)
    todo = written(todo, ledger, f"todo/run={run}")
    # a row per path and blob, so one per blob of todo; the join finds both sides dealt alike. Paths whose hashes collide share a text
    place = F.xxhash64("path", "blob").alias("place")
    texts = history.select("path", text_or_empty().alias("text"), F.sha2(text_or_empty(), 256).alias("blob")).select(place, "blob", "text")
    texts = texts.groupBy("place", "blob").agg(F.first("text").alias("text"))
    new = texts.join(todo.select(place, "blob", "todo"), ["place", "blob"]).select("blob", "text", "todo")
    written(scan(new, rules).dropDuplicates(["blob", "kind", "start", "end"]), ledger, f"findings/run={run}")
    written(todo.select("blob", "todo"), ledger, f"seen/run={run}")
    drop_shuffle_files(spark)
    return at


def _runs(spark: SparkSession, ledger: str, part: str) -> list[str]:
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{ledger}/{part}")
    files = path.getFileSystem(spark._jsc.hadoopConfiguration())
    return [x.getPath().toString() for x in files.listStatus(path)] if files.exists(path) else []


def _read(spark: SparkSession, ledger: str, part: str, schema: str, without: str = "") -> DataFrame:
    paths = [p for p in _runs(spark, ledger, part) if not p.endswith(f"run={without}")]
    return spark.read.schema(schema).parquet(*paths) if paths else spark.createDataFrame([], schema)


def read_seen(spark: SparkSession, ledger: str, without: str = "") -> DataFrame:
    return _read(spark, ledger, "seen", "blob string, todo array<string>", without)


def read_findings(spark: SparkSession, ledger: str) -> DataFrame:
    return _read(spark, ledger, "findings", FINDINGS)


def _listed(kinds: Column) -> Column:
    """kind:start:end of the finds that kinds lets through, by start, then kind, comma-joined."""
    found = F.sort_array(F.collect_list(F.when(kinds, F.struct("start", "rank", "end", "kind"))))
    return F.array_join(F.transform(found, lambda x: F.concat_ws(":", x["kind"], x["start"], x["end"])), ",")


def findings_by_path(at: DataFrame, findings: DataFrame) -> DataFrame:
    """One row per row of at (path, blob): counts of each base kind and all spans of its blob."""
    base = F.col("kind").isin(*BASE)
    counts = [F.count_if(F.col("kind") == k).alias(f"n_{k}") for k in BASE]
    by_blob = findings.groupBy("blob").agg(*counts, _listed(base).alias("base"), _listed(F.lit(True)).alias("spans"))
    return at.join(by_blob, "blob", "left").select("path", *[F.coalesce(f"n_{k}", F.lit(0)).alias(f"n_{k}") for k in BASE], F.sha2(F.coalesce("base", F.lit("")), 256).alias("base_sha256"), F.coalesce("spans", F.lit("")).alias("spans"), "blob")


def op5_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each document is a path with one version, doc_id its path; a row for each row, with its blob's finds.

    Null and empty texts are one blob without finds, a null doc_id is a path like others, repeated rows have equal results.
    """
    ledger = shared_folder(spark, "blob_ledger")
    at = scan_history(load(spark, sf_dir, "documents").select(F.col("doc_id").alias("path"), "text"), ledger)
    found = findings_by_path(at, read_findings(spark, ledger))
    return found.withColumnRenamed("path", "doc_id")
