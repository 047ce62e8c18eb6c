"""The registered queries of this subpackage, and their SQL where SQL can express them."""

from __future__ import annotations

from hopgraph.llm import chat, fertility, jpeg, langid, linededup, mixing, neardup, packing, tokenio, urlfilter

QUERIES = {
    "op1_chat_format": chat.op1_chat_format,
    "op2_jpeg_media": jpeg.op2_jpeg_media,
    "op3_language_id": langid.op3_language_id,
    "op4_retrieval_packing": packing.op4_retrieval_packing,
    "op5_minhash_neardup": neardup.op5_minhash_neardup,
    "op6_line_windows": linededup.op6_line_windows,
    "op6b_passage_runs": linededup.op6b_passage_runs,
    "op7_url_filter": urlfilter.op7_url_filter,
    "op8_token_binary": tokenio.op8_token_binary,
    "op9_temperature_mix": mixing.op9_temperature_mix,
    "op9b_mixing_plan": mixing.op9_plan,
    "op10_tokenizer_fertility": fertility.op10_tokenizer_fertility,
}

ORACLES: dict[str, str] = {
    "op1_chat_format": chat.OP1_SQL,
    "op5_minhash_neardup": neardup.OP5_SQL,
    "op6_line_windows": linededup.OP6_SQL,
    "op9_temperature_mix": mixing.OP9_SQL,
    "op9b_mixing_plan": mixing.OP9_PLAN_SQL,
}
