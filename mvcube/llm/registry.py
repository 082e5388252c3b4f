"""Queries of the ``llm`` subpackage and the SQL that states the same results."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from mvcube.llm.bloom_lm import op9_bloom_lm
from mvcube.llm.bwt_repeats import op1_bwt_repeats
from mvcube.llm.exact_dedup import OP10_SQL, op10_exact_dedup
from mvcube.llm.jaccard_join import op5_jaccard_join
from mvcube.llm.line_dedup import op4_line_dedup
from mvcube.llm.matroska import op2_matroska_media
from mvcube.llm.mil_quality import op6_mil_quality
from mvcube.llm.mixing import op8_source_mix
from mvcube.llm.packing import op7_best_fit_packing
from mvcube.llm.rollup import OP3_SQL, op3_token_rollup

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_bwt_repeats": op1_bwt_repeats,
    "op2_matroska_media": op2_matroska_media,
    "op3_token_rollup": op3_token_rollup,
    "op4_line_dedup": op4_line_dedup,
    "op5_jaccard_join": op5_jaccard_join,
    "op6_mil_quality": op6_mil_quality,
    "op7_best_fit_packing": op7_best_fit_packing,
    "op8_source_mix": op8_source_mix,
    "op9_bloom_lm": op9_bloom_lm,
    "op10_exact_dedup": op10_exact_dedup,
}
ORACLES: dict[str, str] = {"op3_token_rollup": OP3_SQL, "op10_exact_dedup": OP10_SQL}
