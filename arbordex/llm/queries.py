"""The queries of the corpus operators and the SQL that they are held against."""

from __future__ import annotations

from arbordex.llm import balltree, leaks, lines, pieces, quality, repeats, sharding, simhash, urls

QUERIES = {
    "op1_repeated_strings": repeats.op1_repeated_strings,
    "op2_sharding": sharding.op2_sharding,
    "op3_simhash_near_dedup": simhash.op3_simhash_near_dedup,
    "op4_token_counts": pieces.op4_token_counts,
    "op5_piece_encoding": pieces.op5_piece_encoding,
    "op6_exact_top_k": balltree.op6_exact_top_k,
    "op7_quality": quality.op7_quality,
    "op8_url_filter": urls.op8_url_filter,
    "op9_benchmark_leaks": leaks.op9_benchmark_leaks,
    "op10_line_dedup": lines.op10_line_dedup,
}

ORACLE_SQL = {
    "op2_sharding": sharding.op2_sql(),
    "op6_exact_top_k": balltree.OP6_SQL,
    "op8_url_filter": urls.OP8_SQL,
    "op10_line_dedup": lines.OP10_SQL,
}
