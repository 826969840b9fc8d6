"""From raw documents to segmented training text: five stages, each over all that the one before has kept."""

from __future__ import annotations

from collections.abc import Callable
from functools import wraps

from pyspark.sql import DataFrame, SparkSession

from robust_spread.llm import exact_dedup, jaccard_join, latent_leaks, ngram_quality, piece_nbest
from robust_spread.llm.common import drop_shuffle_files, load, shared_folder, shrink_heaps, written

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def _on_small_heaps(stage: Stage) -> Stage:
    """A stage whose executors first give back the heap that the stage before has left."""

    @wraps(stage)
    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        shrink_heaps(spark)
        return stage(spark, docs, sf_dir)

    return run


STAGES = [
    ("quality", _on_small_heaps(ngram_quality.stage)),
    ("exact_dedup", _on_small_heaps(exact_dedup.stage)),
    ("near_dedup", _on_small_heaps(jaccard_join.stage)),
    ("decontamination", _on_small_heaps(latent_leaks.stage)),
    ("segmentation", _on_small_heaps(piece_nbest.stage)),
]

#: The quality model, the latent basis and the piece lattice have no form in SQL; tests hold stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Applies the stages to documents; each stage's result is written to the shared folder and read again."""
    folder = shared_folder(spark, "corpus_pipeline")
    docs = load(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), folder, name)
        drop_shuffle_files(spark)
    return docs
