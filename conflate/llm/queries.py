"""The registered queries of the text operators, and their SQL."""

from __future__ import annotations

from conflate.llm.exact_dedup import OP7_SQL, op7_exact_dedup
from conflate.llm.mixing import op3_mixing
from conflate.llm.packing import op2_packing
from conflate.llm.pitman_yor import op5_lm
from conflate.llm.quality import op8_quality
from conflate.llm.sharding import op9_sharding
from conflate.llm.simhash import op1_simhash
from conflate.llm.substring_dedup import op4_substring_dedup
from conflate.llm.topk import OP6_SQL, op6_topk
from conflate.llm.url_filter import op10_url_filter

QUERIES = {
    "op1_simhash": op1_simhash,
    "op2_packing": op2_packing,
    "op3_mixing": op3_mixing,
    "op4_substring_dedup": op4_substring_dedup,
    "op5_lm": op5_lm,
    "op6_topk": op6_topk,
    "op7_exact_dedup": op7_exact_dedup,
    "op8_quality": op8_quality,
    "op9_sharding": op9_sharding,
    "op10_url_filter": op10_url_filter,
}

SQL = {"op6_topk": OP6_SQL, "op7_exact_dedup": OP7_SQL}
