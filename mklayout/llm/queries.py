"""Registry of this package's queries and their SQL."""

from __future__ import annotations

from .hilbert_ann import op10_hilbert
from .hmm_lm import op9_hmm
from .matroska import op6_matroska
from .packing import op3_packing
from .pipeline import run
from .simhash import op8_simhash
from .suffix_dedup import op4_suffix_array
from .token_files import op2_simple8b
from .toxicity import op1_toxicity
from .viterbi import op7_viterbi
from .warc import ORACLE as WARC_SQL
from .warc import op5_warc


def queries():
    return {"pipeline": run} | {f.__name__: f for f in (op1_toxicity, op2_simple8b, op3_packing, op4_suffix_array, op5_warc, op6_matroska, op7_viterbi, op8_simhash, op9_hmm, op10_hilbert)}


def oracle_sql():
    return {"op5_warc": WARC_SQL}
