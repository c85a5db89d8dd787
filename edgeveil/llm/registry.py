"""The queries of this package and the SQL that some of them are held against."""

from __future__ import annotations

from edgeveil.llm import decontam, htmltext, langid, licenses, mixing, quality, sharding, simhash, suffixes, warc

QUERIES = {
    "op1_langid": langid.op1_langid,
    "op2_sharding": sharding.op2_sharding,
    "op3_html": htmltext.op3_html,
    "op4_simhash": simhash.op4_simhash,
    "op5_decontaminate": decontam.op5_decontaminate,
    "op6_quality": quality.op6_quality,
    "op7_mixing": mixing.op7_mixing,
    "op8_licenses": licenses.op8_licenses,
    "op9_suffixes": suffixes.op9_suffixes,
    "op10_warc": warc.op10_warc,
}
SQL = {"op6_quality": quality.SQL, "op7_mixing": mixing.SQL, "op10_warc": warc.SQL}
