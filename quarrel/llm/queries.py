"""Queries of the corpus operators, and the SQL of those that SQL can express."""

from __future__ import annotations

from .anisotropic import op9_anisotropic_search
from .flac import op2_flac_media
from .language_id import op4_language_id
from .packing import op1_best_fit_packing
from .perspectives import OP7_SQL, op7_perspective_rotation
from .recompression import op3_substring_dedup
from .rollups import OP6_SQL, op6_token_rollups
from .segmentation import op10_gumbel_segmentation
from .sharding import op8_balanced_sharding
from .simhash import op5_simhash_near_dedup

QUERIES = {
    f.__name__: f
    for f in (
        op1_best_fit_packing,
        op2_flac_media,
        op3_substring_dedup,
        op4_language_id,
        op5_simhash_near_dedup,
        op6_token_rollups,
        op7_perspective_rotation,
        op8_balanced_sharding,
        op9_anisotropic_search,
        op10_gumbel_segmentation,
    )
}
ORACLES = {"op6_token_rollups": OP6_SQL, "op7_perspective_rotation": OP7_SQL}
