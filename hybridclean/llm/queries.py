"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from .byte_bpe import op6_byte_bpe
from .language_id import op1_language_id
from .line_dedup import op7_line_dedup
from .metric_search import OP3_SQL, op3_metric_search
from .packing import op10_best_fit_packing
from .personal_data import OP8_SQL, op8_personal_data
from .quality import op4_quality
from .repetition import OP2_SQL, op2_repetition
from .simhash import op5_simhash
from .url_rules import OP9_SQL, op9_url_rules

QUERIES = {
    "op7_line_dedup": op7_line_dedup,
    "op3_metric_search": op3_metric_search,
    "op1_language_id": op1_language_id,
    "op4_quality": op4_quality,
    "op2_repetition": op2_repetition,
    "op5_simhash": op5_simhash,
    "op10_best_fit_packing": op10_best_fit_packing,
    "op6_byte_bpe": op6_byte_bpe,
    "op8_personal_data": op8_personal_data,
    "op9_url_rules": op9_url_rules,
}
ORACLE_SQL = {
    "op3_metric_search": OP3_SQL,
    "op2_repetition": OP2_SQL,
    "op8_personal_data": OP8_SQL,
    "op9_url_rules": OP9_SQL,
}
