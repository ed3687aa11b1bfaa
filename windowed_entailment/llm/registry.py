"""Queries of the corpus operators and their SQL."""

from __future__ import annotations

from .chat import op3_chat_formatting
from .extraction import op9_html_extraction
from .fingerprints import op1_document_fingerprints
from .matroska import op4_media_columns
from .neardup import op6_minhash_near_dedup, op6_sql
from .packing import op10_best_fit_packing
from .quality import op2_quality_classifier
from .sharding import OP7_SQL, op7_extendible_shards
from .toxicity import op8_toxicity
from .transducer import op5_sentencepiece_transducer

QUERIES = {
    f.__name__: f
    for f in (op1_document_fingerprints, op2_quality_classifier, op3_chat_formatting, op4_media_columns, op5_sentencepiece_transducer, op6_minhash_near_dedup, op7_extendible_shards, op8_toxicity, op9_html_extraction, op10_best_fit_packing)
}
SQL = {"op6_minhash_near_dedup": op6_sql(), "op7_extendible_shards": OP7_SQL}
