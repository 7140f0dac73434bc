"""The queries of the training-data operators, by contract name, and their SQL."""

from routeatlas.llm import chat, decontaminate, fingerprint, language, lines, mixing, neardup, quality, sharding, urls

QUERIES = {
    "op1_chat_formatting": chat.op1_chat_formatting,
    "op2_compression_quality": quality.op2_compression_quality,
    "op3_benchmark_decontamination": decontaminate.op3_benchmark_decontamination,
    "op4_url_filter": urls.op4_url_filter,
    "op5_source_mixing": mixing.op5_source_mixing,
    "op6_ppm_language": language.op6_ppm_language,
    "op7_merkle_fingerprint": fingerprint.op7_merkle_fingerprint,
    "op8_kd_sharding": sharding.op8_kd_sharding,
    "op9_minhash_neardup": neardup.op9_minhash_neardup,
    "op10_line_dedup": lines.op10_line_dedup,
}
ORACLE_SQL = {
    "op1_chat_formatting": chat.OP1_SQL,
    "op3_benchmark_decontamination": decontaminate.OP3_SQL,
    "op5_source_mixing": mixing.OP5_SQL,
    "op9_minhash_neardup": neardup.OP9_SQL,
    "op10_line_dedup": lines.OP10_SQL,
}
