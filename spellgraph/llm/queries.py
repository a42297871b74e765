"""The queries of this subpackage and their SQL."""

from __future__ import annotations

import corpus_pipeline
from spellgraph.llm import decontaminate, fingerprints, lines, maxent, mixing, near, quality, secrets, tokens, warc

QUERIES = {
    "op1_kneser_ney": quality.query,
    "op2_secret_randomness": secrets.query,
    "op3_token_blocks": tokens.query,
    "op4_maxent_scores": maxent.query,
    "op5_curriculum_mix": mixing.query,
    "op6_benchmark_windows": decontaminate.query,
    "op7_line_windows": lines.query,
    "op8_winnowing": fingerprints.query,
    "op9_jaccard_components": near.query,
    "op9_jaccard_links": near.links_query,
    "op9_jaccard_pairs": near.pairs_query,
    "op10_warc_segments": warc.query,
    "pipeline": corpus_pipeline.run,
}
ORACLES = {
    "op5_curriculum_mix": mixing.SQL,
    "op6_benchmark_windows": decontaminate.SQL,
    "op7_line_windows": lines.SQL,
    "op9_jaccard_components": near.SQL,
    "op9_jaccard_links": near.LINKS_SQL,
    "op9_jaccard_pairs": near.PAIRS_SQL,
    "op10_warc_segments": warc.SQL,
}
