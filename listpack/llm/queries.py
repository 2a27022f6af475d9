"""The registered queries of the subpackage, by name."""

from __future__ import annotations

from . import decontaminate, html, lines, mixing, repeats, sharding, simhash, topk, toxicity, warc


def queries() -> dict:
    return {
        "op1_decontaminate": decontaminate.op1_decontaminate,
        "op2_simhash_components": simhash.op2_simhash_components,
        "op3_maxscore_topk": topk.op3_maxscore_topk,
        "op4_html_text": html.op4_html_text,
        "op5_repeats": repeats.op5_repeats,
        "op6_warc": warc.op6_warc,
        "op7_lines": lines.op7_lines,
        "op8_pareto_mix": mixing.op8_pareto_mix,
        "op9_toxicity": toxicity.op9_toxicity,
        "op10_feistel_shards": sharding.op10_feistel_shards,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_decontaminate": decontaminate.OP1_SQL, "op3_maxscore_topk": topk.OP3_SQL, "op6_warc": warc.OP6_SQL}
