"""Connected components of links in rounds of DataFrame joins; each round ends in files of the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written


def merge_components(labels: DataFrame, links: DataFrame, folder: str, name: str) -> DataFrame:
    """labels (node, comp) with comp the least node so far; links (a, b) between nodes. Returns labels merged by links.

    Works on the graph of components, which shrinks: every component takes the least label around it, then labels of
    labels are followed. The number of rounds grows with the logarithm of the longest path.
    """
    side = lambda c, out: labels.select(F.col("node").alias(c), F.col("comp").alias(out))
    edges = links.join(side("a", "u"), "a").join(side("b", "v"), "b").filter("u <> v").select("u", "v").distinct()
    edges = written(edges.select(F.explode(F.array(F.struct("u", "v"), F.struct(F.col("v").alias("u"), F.col("u").alias("v")))).alias("e")).select("e.u", "e.v").distinct(), folder, f"{name}-edges")
    if edges.isEmpty():
        return labels
    turn, to = 0, None
    while True:
        turn += 1
        hook = edges.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("p"))
        over = hook.alias("x").join(hook.alias("y"), F.expr("x.p = y.u"), "left").select("x.u", F.coalesce("y.p", "x.p").alias("p"))
        step = written(over, folder, f"{name}-step{turn}")
        to = step if to is None else written(to.alias("t").join(step.alias("s"), F.expr("t.p = s.u"), "left").select("t.u", F.coalesce("s.p", "t.p").alias("p")), folder, f"{name}-to{turn}")
        a, b = step.select(F.col("u"), F.col("p").alias("pu")), step.select(F.col("u").alias("v"), F.col("p").alias("pv"))
        edges = written(edges.join(a, "u").join(b, "v").filter("pu <> pv").select(F.col("pu").alias("u"), F.col("pv").alias("v")).distinct(), folder, f"{name}-edges{turn}")
        if edges.isEmpty():
            break
    moved = to.select(F.col("u").alias("comp"), F.col("p"))
    return written(labels.join(moved, "comp", "left").select("node", F.coalesce("p", "comp").alias("comp")), folder, f"{name}-labels")
