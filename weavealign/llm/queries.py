"""The queries of this subpackage, and the SQL of those that SQL can express."""

from weavealign.llm import crf, forest, hmm, mixture, multiindex, near, packing, substrings, toxicity, trust

QUERIES = {
    "op1_url_trust": trust.op1,
    "op2_source_mixture": mixture.op2,
    "op3_substring_dedup": substrings.op3,
    "op4_isolation_forest": forest.op4,
    "op5_differencing_packs": packing.op5,
    "op6_hidden_markov": hmm.op6,
    "op7_prefix_join": near.op7,
    "op8_multi_index": multiindex.op8,
    "op9_line_crf": crf.op9,
    "op10_ftrl_toxicity": toxicity.op10,
}
SQL = {"op1_url_trust": trust.SQL, "op2_source_mixture": mixture.SQL, "op3_substring_dedup": substrings.SQL, "op7_prefix_join": near.SQL}
