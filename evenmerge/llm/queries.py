"""Queries of the training-data operators, and their SQL where SQL can say them."""

from __future__ import annotations

from evenmerge.llm import licenses, urls
from evenmerge.llm.decontamination import op9_decontamination
from evenmerge.llm.hmm import op7_hmm_score
from evenmerge.llm.hnsw import op1_hnsw_near_duplicates
from evenmerge.llm.jaccard import op2_jaccard_join
from evenmerge.llm.language import op8_language
from evenmerge.llm.licenses import op5_license_scan
from evenmerge.llm.mixing import op6_pivotal_mix
from evenmerge.llm.pii import op4_pii
from evenmerge.llm.toxicity import op10_toxicity
from evenmerge.llm.urls import op3_url_filter

QUERIES = {
    "op1_hnsw_near_duplicates": op1_hnsw_near_duplicates,
    "op2_jaccard_join": op2_jaccard_join,
    "op3_url_filter": op3_url_filter,
    "op4_pii": op4_pii,
    "op5_license_scan": op5_license_scan,
    "op6_pivotal_mix": op6_pivotal_mix,
    "op7_hmm_score": op7_hmm_score,
    "op8_language": op8_language,
    "op9_decontamination": op9_decontamination,
    "op10_toxicity": op10_toxicity,
}

ORACLES = {
    "op3_url_filter": urls.oracle(),
    "op5_license_scan": licenses.oracle(),
}
