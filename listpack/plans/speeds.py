"""Decoding speeds that were measured, as an input table of the trade-off queries."""

# Measured values: million integers a second and core that the decoders reach inside Spark tasks, on lists of more than 16 ids of documents sorted by
# language and text, by `w06_decode_speed_docs_lang_text_doc_id` at sf0.1 with 8 tasks at once.
SPEEDS = {
    "delta": 1.458, "gamma": 1.755, "midpoint": 5.171, "obp_plain": 5.657, "obp_resid": 3.605, "opt_p4d": 16.077, "simple16": 19.862, "simple9": 23.101, "vbyte": 15.634, "zeta3": 1.645,
}
