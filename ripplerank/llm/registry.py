"""The queries of this subpackage and the SQL that some of them equal."""

from __future__ import annotations

from . import doubling, jaccard, lm, mixing, mpeg, pu, sharding, toxicity, winnow, wrapper

QUERIES = {
    "op1_mpeg_audio": mpeg.op1_mpeg_audio,
    "op2_winnowing": winnow.op2_winnowing,
    "op3_mixing": mixing.op3_mixing,
    "op4_sharding": sharding.op4_sharding,
    "op5_jaccard": jaccard.op5_jaccard,
    "op6_lm": lm.op6_lm,
    "op7_doubling": doubling.op7_doubling,
    "op8_quality": pu.op8_quality,
    "op9_wrapper": wrapper.op9_wrapper,
    "op10_toxicity": toxicity.op10_toxicity,
}
ORACLES = {"op2_winnowing": winnow.OP2_SQL, "op3_mixing": mixing.OP3_SQL, "op5_jaccard": jaccard.OP5_SQL, "op7_doubling": doubling.OP7_SQL}
