"""Queries of this subpackage and the SQL that some of them can be compared with."""

from __future__ import annotations

from .decontaminate import OP5_SQL, op5_decontaminate
from .fingerprint import op1_fingerprint
from .gru_lm import op4_gru_lm
from .jaccard_join import OP3_SQL, op3_jaccard_join
from .pii import op8_pii
from .quality import op7_quality
from .sentencepiece_bpe import op6_sentencepiece
from .sharding import op10_sharding
from .toxicity import op2_toxicity
from .url_filter import OP9_SQL, op9_url_filter

QUERIES = {"op4_gru_lm": op4_gru_lm, "op1_fingerprint": op1_fingerprint, "op7_quality": op7_quality, "op2_toxicity": op2_toxicity, "op3_jaccard_join": op3_jaccard_join, "op5_decontaminate": op5_decontaminate, "op6_sentencepiece": op6_sentencepiece, "op8_pii": op8_pii, "op9_url_filter": op9_url_filter, "op10_sharding": op10_sharding}
SQL = {"op3_jaccard_join": OP3_SQL, "op5_decontaminate": OP5_SQL, "op9_url_filter": OP9_SQL}
