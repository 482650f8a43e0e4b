"""Queries and SQL twins of the training-data operators."""

from __future__ import annotations

from .ann import op5_nearest_neighbours
from .decontaminate import OP2_SQL, op2_decontamination
from .html import op8_html_extraction
from .licenses import op3_license_scan
from .nearcopies import op1_minhash_near_dedup
from .packing import op7_packing
from .quality import op10_quality_classifier
from .revisits import OP9_SQL, op9_revisit_resolution
from .substring import op6_substring_dedup
from .suffixes import op4_suffix_array_dedup

QUERIES = {
    f.__name__: f
    for f in (
        op1_minhash_near_dedup,
        op2_decontamination,
        op3_license_scan,
        op4_suffix_array_dedup,
        op5_nearest_neighbours,
        op6_substring_dedup,
        op7_packing,
        op8_html_extraction,
        op9_revisit_resolution,
        op10_quality_classifier,
    )
}
ORACLES = {"op2_decontamination": OP2_SQL, "op9_revisit_resolution": OP9_SQL}
