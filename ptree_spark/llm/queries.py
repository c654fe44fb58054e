"""The opN_ queries of this subpackage and, where SQL can express them, their DuckDB equivalents."""

from ptree_spark.llm import decontamination, exact_dedup, importance, jaccard_join, packing, secret_scan, sstable, suffix_dedup, toxicity, url_filter

QUERIES = {
    "op1_suffix_dedup": suffix_dedup.op1_suffix_dedup,
    "op2_best_fit_packing": packing.op2_best_fit_packing,
    "op3_quality_resampling": importance.op3_quality_resampling,
    "op4_benchmark_decontamination": decontamination.op4_benchmark_decontamination,
    "op5_exact_dedup": exact_dedup.op5_exact_dedup,
    "op6_url_filter": url_filter.op6_url_filter,
    "op7_secret_scan": secret_scan.op7_secret_scan,
    "op8_toxicity": toxicity.op8_toxicity,
    "op9_token_sstables": sstable.op9_token_sstables,
    "op10_ngram_jaccard_join": jaccard_join.op10_ngram_jaccard_join,
}
SQL = {"op4_benchmark_decontamination": decontamination.OP4_SQL, "op5_exact_dedup": exact_dedup.OP5_SQL}
