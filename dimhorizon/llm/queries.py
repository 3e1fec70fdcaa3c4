"""Registered queries of this folder and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .chat import OP4_SQL, op4_perspective_rotation
from .chunking import op2_gear_chunks
from .forest import op7_projection_forest
from .licenses import op6_patience_licenses
from .line_dedup import OP10_SQL, op10_line_spread
from .mixing import op1_temperature_mixing
from .packing import op3_grouping_genetic
from .pii import op8_contextual_pii
from .quality import op9_line_field_quality
from .simhash import op5_simhash_pivots

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_temperature_mixing": op1_temperature_mixing,
    "op2_gear_chunks": op2_gear_chunks,
    "op3_grouping_genetic": op3_grouping_genetic,
    "op4_perspective_rotation": op4_perspective_rotation,
    "op5_simhash_pivots": op5_simhash_pivots,
    "op6_patience_licenses": op6_patience_licenses,
    "op7_projection_forest": op7_projection_forest,
    "op8_contextual_pii": op8_contextual_pii,
    "op9_line_field_quality": op9_line_field_quality,
    "op10_line_spread": op10_line_spread,
}

SQL = {"op4_perspective_rotation": OP4_SQL, "op10_line_spread": OP10_SQL}
