"""The queries of this subpackage and their SQL, by name."""

from __future__ import annotations

from .bpe import op4_bpe_segment_tree
from .decontam import op1_decontamination_qgram
from .embeddings import op9_embedding_cap_filters
from .langid import op6_language_bitmask
from .pii import op7_pii_surrogates
from .preference import OP2_SQL, op2_preference_pairs
from .quality import op10_quality_weak_labels
from .simhash import op5_simhash_positional_index
from .toxicity import op8_toxicity_max_segments
from .training_order import op3_training_order

QUERIES = {
    "op1_decontamination_qgram": op1_decontamination_qgram,
    "op2_preference_pairs": op2_preference_pairs,
    "op3_training_order": op3_training_order,
    "op4_bpe_segment_tree": op4_bpe_segment_tree,
    "op5_simhash_positional_index": op5_simhash_positional_index,
    "op6_language_bitmask": op6_language_bitmask,
    "op7_pii_surrogates": op7_pii_surrogates,
    "op8_toxicity_max_segments": op8_toxicity_max_segments,
    "op9_embedding_cap_filters": op9_embedding_cap_filters,
    "op10_quality_weak_labels": op10_quality_weak_labels,
}

ORACLES: dict[str, str] = {"op2_preference_pairs": OP2_SQL}
