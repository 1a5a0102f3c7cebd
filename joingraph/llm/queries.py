"""The queries of this subpackage and the SQL that checks them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from joingraph.llm.bpe import op3
from joingraph.llm.chosen_path import op4
from joingraph.llm.exact_dedup import OP8_SQL, op8
from joingraph.llm.fm_dedup import op10
from joingraph.llm.line_dedup import OP9_SQL, op9
from joingraph.llm.packing import op5
from joingraph.llm.quality import op2
from joingraph.llm.secret_scan import op7
from joingraph.llm.sharding import op1
from joingraph.llm.suffix_dedup import op6

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_kd_sharding": op1,
    "op2_quality_rules": op2,
    "op3_byte_bpe": op3,
    "op4_chosen_path_join": op4,
    "op5_cost_packing": op5,
    "op6_suffix_dedup": op6,
    "op7_secret_scan": op7,
    "op8_exact_dedup": op8,
    "op9_line_winnowing": op9,
    "op10_fm_index_dedup": op10,
}

ORACLES: dict[str, str] = {
    "op8_exact_dedup": OP8_SQL,
    "op9_line_winnowing": OP9_SQL,
}
