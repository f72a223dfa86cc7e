"""Registered queries of the training-data operators and their SQL."""

from __future__ import annotations

from finegrain.llm import decontaminate, fixity, licences, linefreq, linespread, lmscore, mixing, neardup, quality, secrets

QUERIES = {
    "op1_merkle_fixity": fixity.op1_merkle_fixity,
    "op2_winnowing": decontaminate.op2_winnowing,
    "op3_secret_crf": secrets.op3_secret_crf,
    "op4_entropy_mix": mixing.op4_entropy_mix,
    "op5_quality_ri": quality.op5_quality_ri,
    "op6_gru_lm": lmscore.op6_gru_lm,
    "op7_line_frequency": linefreq.op7_line_frequency,
    "op8_license_dice": licences.op8_license_dice,
    "op9_gray_simhash": neardup.op9_gray_simhash,
    "op10_line_spread": linespread.op10_line_spread,
}

ORACLES = {
    "op1_merkle_fixity": fixity.OP1_SQL,
    "op2_winnowing": decontaminate.OP2_SQL,
    "op7_line_frequency": linefreq.OP7_SQL,
    "op10_line_spread": linespread.OP10_SQL,
}
