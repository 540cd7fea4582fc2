"""The corpus operators' queries, and SQL for those that SQL can express."""

from __future__ import annotations

from netfacility.llm.op1_toxic_segments import op1_toxic_segments
from netfacility.llm.op2_cross_polytope import op2_cross_polytope
from netfacility.llm.op3_substring import OP3_SQL, op3_substring_dedup
from netfacility.llm.op4_secret_markov import op4_secret_markov
from netfacility.llm.op5_simple8b import op5_simple8b
from netfacility.llm.op6_spaced_seeds import op6_spaced_seeds
from netfacility.llm.op7_parity_join import OP7_SQL, op7_parity_join
from netfacility.llm.op8_tree_weighting import op8_tree_weighting
from netfacility.llm.op9_rotation import OP9_SQL, op9_perspective_rotation
from netfacility.llm.op10_pieces import op10_pieces

QUERIES = {
    f.__name__: f
    for f in (
        op1_toxic_segments,
        op2_cross_polytope,
        op3_substring_dedup,
        op4_secret_markov,
        op5_simple8b,
        op6_spaced_seeds,
        op7_parity_join,
        op8_tree_weighting,
        op9_perspective_rotation,
        op10_pieces,
    )
}
SQL: dict[str, str] = {
    "op3_substring_dedup": OP3_SQL,
    "op7_parity_join": OP7_SQL,
    "op9_perspective_rotation": OP9_SQL,
}
