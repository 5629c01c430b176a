"""The corpus queries of __spark_entry__.py and their SQL."""

from __future__ import annotations

from setsim.llm import langid, lattice, mixing, mjpeg, packing, phrases, runindex, simhash, toxicity, wrapper


def queries() -> dict:
    return {
        "op1_substring": runindex.op1_substring,
        "op2_lattice": lattice.op2_lattice,
        "op3_simhash": simhash.op3_simhash,
        "op4_media": mjpeg.op4_media,
        "op5_pack": packing.op5_pack,
        "op6_wrapper": wrapper.op6_wrapper,
        "op7_toxicity": toxicity.op7_toxicity,
        "op8_langid": langid.op8_langid,
        "op9_phrases": phrases.op9_phrases,
        "op10_mix": mixing.op10_mix,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_substring": runindex.OP1_SQL,
        "op2_lattice": lattice.OP2_SQL,
        "op9_phrases": phrases.OP9_SQL,
        "op10_mix": mixing.OP10_SQL,
    }
