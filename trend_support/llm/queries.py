"""The ten operators' queries, their DuckDB SQL where SQL can express them, and their names."""

from __future__ import annotations

from .chat_rotation import OP4_SQL, op4_chat_rotation
from .curve_search import OP9_SQL, op9_curve_neighbours
from .embedding_dedup import OP2_SQL, op2_embedding_near_dedup
from .line_dedup import OP10_SQL, op10_line_dedup
from .ngram_join import OP5_SQL, op5_ngram_jaccard_join

from .source_mixing import OP3_SQL, op3_source_mixing
from .substring_dedup import OP8_SQL, op8_substring_dedup

from .toxicity import op1_toxicity_crf

from .wrappers import op6_html_wrappers
from .piece_sampling import op7_piece_sampling

QUERIES = {
    "op6_html_wrappers": op6_html_wrappers,
    "op7_piece_sampling": op7_piece_sampling,
    "op1_toxicity_crf": op1_toxicity_crf,
    "op3_source_mixing": op3_source_mixing,
    "op4_chat_rotation": op4_chat_rotation,
    "op2_embedding_near_dedup": op2_embedding_near_dedup,
    "op9_curve_neighbours": op9_curve_neighbours,
    "op8_substring_dedup": op8_substring_dedup,
    "op10_line_dedup": op10_line_dedup,
    "op5_ngram_jaccard_join": op5_ngram_jaccard_join,
}
ORACLE_SQL: dict[str, str] = {
    "op3_source_mixing": OP3_SQL,
    "op4_chat_rotation": OP4_SQL,
    "op2_embedding_near_dedup": OP2_SQL,
    "op9_curve_neighbours": OP9_SQL,
    "op5_ngram_jaccard_join": OP5_SQL,
    "op8_substring_dedup": OP8_SQL,
    "op10_line_dedup": OP10_SQL,
}


def _pipeline(spark, sf_dir: str):
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES["pipeline"] = _pipeline
