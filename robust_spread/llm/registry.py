"""The queries of this subpackage and their SQL."""

from __future__ import annotations

import corpus_pipeline  # at the top of the repository, and counted as part of this subpackage

from . import exact_dedup, jaccard_join, latent_leaks, ngram_quality, piece_nbest, repeat_removal, secrets, token_counts, token_shards, warc


def queries() -> dict:
    return {
        "pipeline": corpus_pipeline.run,
        "op1_warc_derivatives": warc.op1_warc_derivatives,
        "op2_repeat_removal": repeat_removal.op2_repeat_removal,
        "op3_token_counts": token_counts.op3_token_counts,
        "op4_piece_nbest": piece_nbest.op4_piece_nbest,
        "op5_secret_scan": secrets.op5_secret_scan,
        "op6_exact_dedup": exact_dedup.op6_exact_dedup,
        "op7_latent_leaks": latent_leaks.op7_latent_leaks,
        "op8_token_shards": token_shards.op8_token_shards,
        "op9_ngram_quality": ngram_quality.op9_ngram_quality,
        "op10_jaccard_join": jaccard_join.op10_jaccard_join,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_warc_derivatives": warc.OP1_SQL, "op6_exact_dedup": exact_dedup.OP6_SQL}
