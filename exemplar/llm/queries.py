"""The queries of this subpackage and the SQL for their rows."""

from __future__ import annotations

from exemplar.llm.bpe import op3_bpe
from exemplar.llm.kd_sharding import op8_kd_sharding
from exemplar.llm.minmax_dedup import op9_minmax_dedup
from exemplar.llm.nn_descent import op1_nn_descent
from exemplar.llm.packing import op5_best_fit_packing
from exemplar.llm.pii import op10_pii
from exemplar.llm.quality_rules import op4_quality_rules
from exemplar.llm.secrets import op7_secret_scan
from exemplar.llm.suffix_dedup import op2_suffix_dedup
from exemplar.llm.token_counts import op6_token_counts

QUERIES = {
    "op1_nn_descent": op1_nn_descent,
    "op2_suffix_dedup": op2_suffix_dedup,
    "op3_bpe": op3_bpe,
    "op4_quality_rules": op4_quality_rules,
    "op5_best_fit_packing": op5_best_fit_packing,
    "op6_token_counts": op6_token_counts,
    "op7_secret_scan": op7_secret_scan,
    "op8_kd_sharding": op8_kd_sharding,
    "op9_minmax_dedup": op9_minmax_dedup,
    "op10_pii": op10_pii,
}
ORACLES: dict[str, str] = {}
