"""Queries of this subpackage by name, and their DuckDB twins where SQL can express them."""

from ringjoin.llm.bpe import op9_bpe_codec
from ringjoin.llm.mixing import op5_source_mix
from ringjoin.llm.near_dedup import op2_near_dedup
from ringjoin.llm.pii import op3_pii
from ringjoin.llm.quality import op4_quality
from ringjoin.llm.suffix_dedup import op8_suffix_dedup
from ringjoin.llm.token_counts import op1_token_counts
from ringjoin.llm.top_k import ORACLE as TOP_K_SQL
from ringjoin.llm.top_k import op10_top_k
from ringjoin.llm.url_filter import op7_url_filter
from ringjoin.llm.vector_dedup import ORACLE as VECTOR_SQL
from ringjoin.llm.vector_dedup import op6_vector_dedup

QUERIES = {
    "op1_token_counts": op1_token_counts,
    "op2_near_dedup": op2_near_dedup,
    "op3_pii": op3_pii,
    "op4_quality": op4_quality,
    "op5_source_mix": op5_source_mix,
    "op6_vector_dedup": op6_vector_dedup,
    "op7_url_filter": op7_url_filter,
    "op8_suffix_dedup": op8_suffix_dedup,
    "op9_bpe_codec": op9_bpe_codec,
    "op10_top_k": op10_top_k,
}

ORACLES: dict[str, str] = {"op6_vector_dedup": VECTOR_SQL, "op10_top_k": TOP_K_SQL}
