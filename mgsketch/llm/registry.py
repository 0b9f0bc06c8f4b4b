"""The operators' queries and, where SQL can express them, their oracles."""

from __future__ import annotations

from . import html, langid, minhash, mixing, packing, scoring, suffix, urls, vectors

QUERIES = {
    "op7_html_extraction": html.op7_html_extraction,
    "op6_url_filters": urls.op6_url_filters,
    "op3_lattice_scoring": scoring.op3_lattice_scoring,
    "op1_language_id": langid.op1_language_id,
    "op9_exact_top_k": vectors.op9_exact_top_k,
    "op5_inverted_file_search": vectors.op5_inverted_file_search,
    "op8_suffix_array_dedup": suffix.op8_suffix_array_dedup,
    "op4_best_fit_packing": packing.op4_best_fit_packing,
    "op2_minhash_near_dedup": minhash.op2_minhash_near_dedup,
    "op10_mix_sources": mixing.op10_mix_sources,
}
ORACLES: dict[str, str] = {
    "op9_exact_top_k": vectors.OP9_SQL,
    "op10_mix_sources": mixing.OP10_SQL,
}
