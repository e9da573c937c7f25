"""The experiment workloads W1 to W22, each as the registered queries that make it up."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from packdex.plans.catalog import QUERIES

WORKLOADS: dict[str, tuple[str, ...]] = {
    "W1": ("collection_stats",),
    "W2": ("code_table",),
    "W3": ("size_fixed_binary", "size_gamma", "size_delta", "size_scaled_median"),
    "W4": ("size_selector_huffman", "size_scaled_median"),
    "W5": ("size_freq_gamma", "freq_code_ablation"),
    "W6": ("size_positions_delta", "size_positions_global", "size_positions_local", "size_positions_global_capped"),
    "W7": ("size_layouts", "size_word_level"),
    "W8": ("common_word_share", "entry_growth", "fold_stop_savings", "suppress_common_positions", "q_phrase_suppressed"),
    "W9": ("pair_true_share",),
    "W10": ("sig_pair_build", "sig_density", "sig_survival", "sig_model"),
    "W11": ("block_utilisation", "block_pack", "block_oversize"),
    "W12": ("sig_dominance", "sig_vs_inverted", "access_counts", "early_stop_accesses", "slice_vs_entry", "sig_spectrum"),
    "W13": ("bits_per_posting", "size_pair_44"),
    "W14": ("rank_basic", "rank_freq", "rank_len_words", "rank_len_weights", "rank_quality", "rank_precision"),
    "W15": ("vocab_memory", "vocab_growth", "rare_word_profile", "table_memory"),
    "W16": ("invert_batched", "invert_freq"),
    "W17": ("batch_update_saving", "insert_equals_rebuild"),
    "W18": ("order_ablation",),
    "W19": ("q_and", "q_and_narrowing", "q_and_early_stop", "q_and_cost_stop", "q_and_bitmap", "q_and_word_level", "sig_word_query", "q_scan_baseline"),
    "W20": ("q_phrase", "q_phrase_word_level", "q_phrase_scan", "q_phrase_suppressed", "q_phrase_signature", "q_near", "q_near_ordered"),
    "W21": ("q_prefix", "q_substring", "q_regex", "q_stem"),
    "W22": ("text_plus_index",),
}

#: Rows of the tables of sizes, by the query that gives them.
SIZE_ROWS = {"W3": WORKLOADS["W3"], "W5": ("size_freq_gamma",), "W6": WORKLOADS["W6"][:3]}


def run_workload(name: str, spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """The results of a workload's queries, by their names."""
    return {q: QUERIES[q](spark, sf_dir) for q in WORKLOADS[name]}


def size_table(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """A workload of sizes as a table: a row for each method and a column for each collection, in per cent of the text."""
    parts = [QUERIES[q](spark, sf_dir).select(F.lit(q).alias("method"), "coll", (F.col("pct_x100") / 100).alias("percent")) for q in SIZE_ROWS[name]]
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out.groupBy("method").pivot("coll").agg(F.first("percent"))
