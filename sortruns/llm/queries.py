"""The operators' queries over whole tables, and SQL for those that SQL can express."""

from __future__ import annotations

from .bpe import op5_byte_bpe
from .bwtdup import OP3_SQL, op3_substring_dedup
from .exactdup import OP2_SQL, op2_exact_dedup
from .hostgraph import OP8_SQL, op8_url_filter
from .langid import op1_language_id
from .minhash import OP7_SQL, op7_minhash_dedup
from .packing import op10_packing
from .pii import op9_pii
from .topk import OP6_SQL, op6_topk
from .toxicity import op4_toxicity

QUERIES = {
    f.__name__: f
    for f in (op1_language_id, op2_exact_dedup, op3_substring_dedup, op4_toxicity, op5_byte_bpe, op6_topk, op7_minhash_dedup, op8_url_filter, op9_pii, op10_packing)
}
ORACLES = {"op2_exact_dedup": OP2_SQL, "op3_substring_dedup": OP3_SQL, "op6_topk": OP6_SQL, "op7_minhash_dedup": OP7_SQL, "op8_url_filter": OP8_SQL}
