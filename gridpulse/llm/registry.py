"""The queries of the training-data operators and their DuckDB twins, by name."""

from gridpulse.llm import chat, crossentropy, decontaminate, lattice, pages, repetition, secrets, separators, setsketch, wavelet

QUERIES = {
    "op1_suffix_repetition": repetition.query,
    "op2_setsketch_duplicates": setsketch.query,
    "op3_entropy_secrets": secrets.query,
    "op4_string_tiling": decontaminate.query,
    "op5_separator_scan": separators.query,
    "op6_host_suffixes": pages.query,
    "op7_cross_entropy": crossentropy.query,
    "op8_wavelet_shards": wavelet.query,
    "op9_chat_parts": chat.query,
    "op10_lattice_sampling": lattice.query,
}
ORACLES = {
    "op1_suffix_repetition": repetition.ORACLE,
    "op2_setsketch_duplicates": setsketch.ORACLE,
    "op3_entropy_secrets": secrets.ORACLE,
    "op9_chat_parts": chat.ORACLE,
}
