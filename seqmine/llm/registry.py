"""Queries of the corpus operators and the oracles of those that SQL can express."""

from __future__ import annotations

from seqmine.llm.exact_dedup import OP1_SQL, op1_exact_dedup
from seqmine.llm.license_scan import op7_license_scan
from seqmine.llm.packing import op2_best_fit_packing
from seqmine.llm.page_diff import op5_page_differencing
from seqmine.llm.piece_codec import op3_sentencepiece
from seqmine.llm.quality import op4_quality_resampling
from seqmine.llm.shingle_join import OP10_SQL, op10_ngram_join
from seqmine.llm.spot_pairs import op9_spotsigs_pairs
from seqmine.llm.spotsigs import op9_spotsigs
from seqmine.llm.suffix_dedup import op6_suffix_dedup
from seqmine.llm.toxicity import op8_toxicity

QUERIES = {
    "op1_exact_dedup": op1_exact_dedup,
    "op2_best_fit_packing": op2_best_fit_packing,
    "op3_sentencepiece": op3_sentencepiece,
    "op4_quality_resampling": op4_quality_resampling,
    "op5_page_differencing": op5_page_differencing,
    "op6_suffix_dedup": op6_suffix_dedup,
    "op7_license_scan": op7_license_scan,
    "op8_toxicity": op8_toxicity,
    "op9_spotsigs": op9_spotsigs,
    "op9_spotsigs_pairs": op9_spotsigs_pairs,
    "op10_ngram_join": op10_ngram_join,
}
ORACLES = {"op1_exact_dedup": OP1_SQL, "op10_ngram_join": OP10_SQL}
