"""The registered queries of this subpackage and, where SQL can say it, their SQL."""

from driftcontrast.llm import decontam, idfiles, langid, media, neardup, packing, pages, sharding, substrings, toxicity

QUERIES = {
    "op1_decontaminate": decontam.op1_decontaminate,
    "op2_toxicity": toxicity.op2_toxicity,
    "op3_media": media.op3_media,
    "op4_language": langid.op4_language,
    "op5_main_text": pages.op5_main_text,
    "op6_shard": sharding.op6_shard,
    "op7_pack": packing.op7_pack,
    "op8_neardup": neardup.op8_neardup,
    "op9_token_ids": idfiles.op9_token_ids,
    "op10_substrings": substrings.op10_substrings,
}
SQL = {
    "op1_decontaminate": decontam.OP1_SQL,
    "op8_neardup": neardup.OP8_SQL,
    "op10_substrings": substrings.OP10_SQL,
}
