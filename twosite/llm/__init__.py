"""Corpus operators for training data. Nothing outside of this package imports it but `__spark_entry__`."""

from twosite.llm import attention_quality, bpe_transducer, html_text, line_alignment, line_frequency, maxscore, minmax_dedup, packing, suffix_repeats, url_filter


def queries():
    return {
        f.__name__: f
        for f in (
            attention_quality.op1_attention,
            suffix_repeats.op2_interval_tree,
            line_frequency.op3_line_frequency,
            bpe_transducer.op4_bpe_transducer,
            html_text.op5_line_blocks,
            maxscore.op6_maxscore,
            packing.op7_sum_of_squares,
            minmax_dedup.op8_minmax,
            url_filter.op9_url_bloom,
            line_alignment.op10_line_alignment,
        )
    }


def oracle_sql():
    return {"op3_line_frequency": line_frequency.ORACLE, "op6_maxscore": maxscore.ORACLE, "op9_url_bloom": url_filter.ORACLE}
