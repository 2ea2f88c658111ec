"""The queries of this subpackage by name, and SQL for those that SQL can express."""

from __future__ import annotations

from .hash_ring import op6_hash_ring
from .itq import op1_itq
from .lang_id import op2_lang_id
from .line_dedup import ORACLE, op7_line_dedup
from .mixing import op3_mixing
from .packing import op9_karmarkar_karp
from .quality_rules import op5_quality_rules
from .quotes import op4_quotation_linking
from .set_sketch import op8_set_sketch
from .suffix_dedup import op10_suffix_dedup

QUERIES = {
    f.__name__: f
    for f in (op1_itq, op2_lang_id, op3_mixing, op4_quotation_linking, op5_quality_rules, op6_hash_ring, op7_line_dedup, op8_set_sketch, op9_karmarkar_karp, op10_suffix_dedup)
}

ORACLES = {"op7_line_dedup": ORACLE}
