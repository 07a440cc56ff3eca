"""The registered queries of the text operators, and SQL where it can express them."""

from __future__ import annotations

from . import decontaminate, jaccard, lines, packing, passages, quality, tokens, toolcalls, toxicity, urlfilter


def queries() -> dict:
    return {
        "op1_tool_calls": toolcalls.op1_tool_calls,
        "op2_repeated_passages": passages.op2_repeated_passages,
        "op3_prefix_tree_join": jaccard.op3_prefix_tree_join,
        "op4_toxicity": toxicity.op4_toxicity,
        "op5_divergence": quality.op5_divergence,
        "op6_token_counts": tokens.op6_token_counts,
        "op7_best_two_fit": packing.op7_best_two_fit,
        "op8_decontaminate": decontaminate.op8_decontaminate,
        "op9_fuzzy_lines": lines.op9_fuzzy_lines,
        "op10_temporal_lists": urlfilter.op10_temporal_lists,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_tool_calls": toolcalls.OP1_SQL, "op10_temporal_lists": urlfilter.OP10_SQL}
