"""The queries of this package and their SQL."""

from runcube.llm import forest, licenses, lines, mixing, neighbours, pieces, private, quality, simhash, toxicity

QUERIES = {
    "op1_line_dedup": lines.op1_line_dedup,
    "op2_mixing": mixing.op2_mixing,
    "op3_licenses": licenses.op3_licenses,
    "op4_sentencepiece": pieces.op4_sentencepiece,
    "op5_toxicity": toxicity.op5_toxicity,
    "op6_quality_rules": quality.op6_quality_rules,
    "op7_neighbours": forest.op7_neighbours,
    "op8_quality_classifier": neighbours.op8_quality_classifier,
    "op9_private": private.op9_private,
    "op10_simhash": simhash.op10_simhash,
}
ORACLES = {"op2_mixing": mixing.SQL}
