"""The registered queries of the text operators, and their SQL where SQL can express them."""

from __future__ import annotations

from .byte_bpe import op8_byte_bpe
from .exact_dedup import OP2_SQL, op2_exact_dedup
from .language_id import op9_language_id
from .license_scan import op3_license_scan
from .packing import op6_packing
from .passages import op4_passages
from .pii import op10_pii
from .ppm import op1_ppm
from .quality import op5_quality
from .simhash import op7_simhash

QUERIES = {f.__name__: f for f in (op1_ppm, op2_exact_dedup, op3_license_scan, op4_passages, op5_quality, op6_packing, op7_simhash, op8_byte_bpe, op9_language_id, op10_pii)}
ORACLE_SQL = {"op2_exact_dedup": OP2_SQL}
