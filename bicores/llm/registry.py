"""Queries and oracle SQL of this subpackage."""

from bicores.llm import fingerprint, language, lm, minhash, mixing, packing, quality, sitestyle, substring, vectors

QUERIES = {
    "op1_main_text": sitestyle.op1_main_text,
    "op2_mix": mixing.op2_mix,
    "op3_substring": substring.op3_substring,
    "op4_quality": quality.op4_quality,
    "op5_minhash": minhash.op5_minhash,
    "op6_fingerprint": fingerprint.op6_fingerprint,
    "op7_lm": lm.op7_lm,
    "op8_vectors": vectors.op8_vectors,
    "op9_pack": packing.op9_pack,
    "op10_language": language.op10_language,
}
ORACLES = {**mixing.ORACLES}
