"""The queries of this subpackage and their SQL, for the entry module."""

from __future__ import annotations

from relsky.llm import embeddings, exact_dedup, language_id, mixing, pieces, simhash, substrings, token_count, token_file, warc

QUERIES = {
    "op1_language_id": language_id.op1_language_id,
    "op2_token_file": token_file.op2_token_file,
    "op3_source_mix": mixing.op3_source_mix,
    "op4_sentencepiece": pieces.op4_sentencepiece,
    "op5_warc": warc.op5_warc,
    "op6_repeated_substrings": substrings.op6_repeated_substrings,
    "op7_token_count": token_count.op7_token_count,
    "op8_exact_dedup": exact_dedup.op8_exact_dedup,
    "op9_simhash": simhash.op9_simhash,
    "op10_embedding_dedup": embeddings.op10_embedding_dedup,
}
ORACLES = {
    "op3_source_mix": mixing.OP3_SQL,
    "op5_warc": warc.OP5_SQL,
    "op8_exact_dedup": exact_dedup.OP8_SQL,
    "op10_embedding_dedup": embeddings.OP10_SQL,
}
