"""Registry of the training-data queries and their DuckDB oracles."""

import corpus_pipeline
from coldstore.llm.bpe import op6_bpe_round_trip
from coldstore.llm.embeddings import OP10_SQL, op10_embedding_near_dedup
from coldstore.llm.jaccard import OP1_SQL, op1_ngram_jaccard_join
from coldstore.llm.language import op4_language_id
from coldstore.llm.lines import OP2_SQL, op2_line_dedup
from coldstore.llm.mixing import op9_mix_sources
from coldstore.llm.planes import op5_token_planes
from coldstore.llm.quality import op7_quality_classifier
from coldstore.llm.substring import OP8_SQL, op8_substring_dedup
from coldstore.llm.topk import OP3_SQL, op3_exact_top_k

QUERIES = {
    "op1_ngram_jaccard_join": op1_ngram_jaccard_join,
    "op2_line_dedup": op2_line_dedup,
    "op3_exact_top_k": op3_exact_top_k,
    "op4_language_id": op4_language_id,
    "op5_token_planes": op5_token_planes,
    "op6_bpe_round_trip": op6_bpe_round_trip,
    "op7_quality_classifier": op7_quality_classifier,
    "op8_substring_dedup": op8_substring_dedup,
    "op9_mix_sources": op9_mix_sources,
    "op10_embedding_near_dedup": op10_embedding_near_dedup,
    "pipeline": corpus_pipeline.run,
}
ORACLES = {
    "op1_ngram_jaccard_join": OP1_SQL,
    "op2_line_dedup": OP2_SQL,
    "op3_exact_top_k": OP3_SQL,
    "op8_substring_dedup": OP8_SQL,
    "op10_embedding_near_dedup": OP10_SQL,
}
