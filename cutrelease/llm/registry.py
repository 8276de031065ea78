"""Queries and SQL of the corpus operators, by name."""

from __future__ import annotations

import corpus_pipeline

from . import op5_decontamination as op5
from . import op6_super_minhash as op6
from . import op7_piece_codec as op7
from . import op8_line_dedup as op8
from . import op10_secret_ledger as op10
from .op1_token_counts import op1_token_counts
from .op2_language_gru import op2_language_gru
from .op3_sparse_suffixes import op3_sparse_suffixes
from .op4_quality_forest import op4_quality_forest
from .op9_pseudo_likelihood import op9_pseudo_likelihood

QUERIES = {
    "op1_token_counts": op1_token_counts,
    "op2_language_gru": op2_language_gru,
    "op3_sparse_suffixes": op3_sparse_suffixes,
    "op4_quality_forest": op4_quality_forest,
    "op5_decontamination": op5.op5_decontamination,
    "op6_super_minhash": op6.op6_super_minhash,
    "op7_piece_codec": op7.op7_piece_codec,
    "op8_line_dedup": op8.op8_line_dedup,
    "op9_pseudo_likelihood": op9_pseudo_likelihood,
    "pipeline": corpus_pipeline.run,
    "op10_secret_ledger": op10.op10_secret_ledger,
}
ORACLES: dict[str, str] = {"op5_decontamination": op5.SQL, "op6_super_minhash": op6.SQL, "op10_secret_ledger": op10.SQL}
