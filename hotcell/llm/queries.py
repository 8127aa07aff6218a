"""Queries and SQL of the training-data operators, by registered name."""

from .bpe import op1_byte_bpe
from .decontaminate import OP10_SQL, op10_decontamination
from .embeddings import op4_embedding_dedup
from .hilbert import op3_hilbert_shards
from .line_dedup import op2_line_dedup
from .pii import op6_pii
from .simhash import op5_simhash
from .suffix_dedup import op9_repeated_passages
from .token_counts import op8_token_counts
from .toxicity import op7_toxicity

QUERIES = {
    "op1_byte_bpe": op1_byte_bpe,
    "op2_line_dedup": op2_line_dedup,
    "op3_hilbert_shards": op3_hilbert_shards,
    "op4_embedding_dedup": op4_embedding_dedup,
    "op5_simhash": op5_simhash,
    "op6_pii": op6_pii,
    "op7_toxicity": op7_toxicity,
    "op8_token_counts": op8_token_counts,
    "op9_repeated_passages": op9_repeated_passages,
    "op10_decontamination": op10_decontamination,
}

SQL = {"op10_decontamination": OP10_SQL}
