"""The queries of this subpackage and the SQL that gives the same rows, where SQL can."""

from __future__ import annotations

from mdlseq.llm import decontamination, licenses, neighbours, packing, secrets, sharding, simhash, tokens, toxicity, urls

QUERIES = {
    "op1_hilbert_sharding": sharding.op1_hilbert_sharding,
    "op2_license_diagonals": licenses.op2_license_diagonals,
    "op3_template_decontamination": decontamination.op3_template_decontamination,
    "op4_multi_index_hashing": neighbours.op4_multi_index_hashing,
    "op5_toxicity_field": toxicity.op5_toxicity_field,
    "op6_recursive_secret_scan": secrets.op6_recursive_secret_scan,
    "op7_url_language_model": urls.op7_url_language_model,
    "op8_power_of_two_packing": packing.op8_power_of_two_packing,
    "op9_simhash_pigeonring": simhash.op9_simhash_pigeonring,
    "op10_token_counts": tokens.op10_token_counts,
}

ORACLES = {
    "op1_hilbert_sharding": sharding.ORACLE,
    "op2_license_diagonals": licenses.ORACLE,
}
