"""The queries of the training-data operators and their SQL, as __spark_entry__ registers them."""

from __future__ import annotations

from .license_scan import op10_license_scan
from .matroska import op1_matroska
from .near_dedup import OP4_SQL, op4_near_dedup
from .packing import op2_best_fit_packing
from .pii import op5_pii
from .prefix_bpe import op3_prefix_bpe
from .quality_rules import OP6_SQL, op6_quality_rules
from .quality_classifier import op8_quality_classifier
from .quotation import ORACLE_SQL as OP7_SQL
from .quotation import op7_quotation_linking
from .substring_dedup import OP9_SQL, op9_substring_dedup

QUERIES = {"op1_matroska": op1_matroska, "op2_best_fit_packing": op2_best_fit_packing, "op3_prefix_bpe": op3_prefix_bpe, "op4_near_dedup": op4_near_dedup, "op5_pii": op5_pii, "op6_quality_rules": op6_quality_rules, "op7_quotation_linking": op7_quotation_linking, "op8_quality_classifier": op8_quality_classifier, "op9_substring_dedup": op9_substring_dedup, "op10_license_scan": op10_license_scan}
SQL = {"op4_near_dedup": OP4_SQL, "op6_quality_rules": OP6_SQL, "op7_quotation_linking": OP7_SQL, "op9_substring_dedup": OP9_SQL}
