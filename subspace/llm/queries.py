"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from subspace.llm import bpe_rounds, hyper_lang, jaccard_join, line_windows, ogg_media, online_packing, pivot_index, role_repair, url_cascade, warc_zstd

QUERIES = {
    "op1_ogg_media": ogg_media.op1_ogg_media,
    "op2_hyper_lang": hyper_lang.op2_hyper_lang,
    "op3_url_cascade": url_cascade.op3_url_cascade,
    "op4_line_windows": line_windows.op4_line_windows,
    "op5_pivot_index": pivot_index.op5_pivot_index,
    "op6_bpe_rounds": bpe_rounds.op6_bpe_rounds,
    "op7_jaccard_join": jaccard_join.op7_jaccard_join,
    "op8_warc_zstd": warc_zstd.op8_warc_zstd,
    "op9_role_repair": role_repair.op9_role_repair,
    "op10_online_packing": online_packing.op10_online_packing,
}

#: Queries that SQL cannot express are tested in tests/llm against brute force, round trips or held-out accuracy.
ORACLES = {
    "op3_url_cascade": url_cascade.ORACLE,
    "op4_line_windows": line_windows.ORACLE,
    "op7_jaccard_join": jaccard_join.ORACLE,
    "op8_warc_zstd": warc_zstd.ORACLE,
}
