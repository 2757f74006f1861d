"""Prints the experiment tables: python experiments.py SF_DIR[,SF_DIR ...] [GROUP ...]

Several folders show how a measure moves with the size of the data.

Groups: counting, operations, accuracy, approximate, layers, risk, index, time.
"""

from __future__ import annotations

import sys

GROUPS = {
    "counting": ["time_counts_w1", "time_counts_w3", "time_counts_w4", "early_stages_w3"],
    "operations": [*[f"ops_grid_w{k}" for k in range(1, 9)], "priority_weights_w6"],
    "accuracy": ["accuracy_table_w4_correlated", "accuracy_table_w8_distinct", "accuracy_table_w5_distinct", "accuracy_w4_correlated", "accuracy_w4_bernoulli", "accuracy_w4_join_first", "accuracy_w8_distinct", "accuracy_w8_bernoulli", "accuracy_w5_distinct", "accuracy_w5_bernoulli", "join_size_ratio_w4", "sample_ratio_w4", "sample_ratio_w8", "sample_ratio_w5", "estimator_study_w4", "choose_sampler"],
    "approximate": ["approx_time_w4", "approx_time_w8"],
    "layers": [f"mup_grid_w{k}" for k in range(1, 9)],
    "risk": ["risk_report_w2", "risk_report_w5", "risk_report_w6", "threshold_by_layer_w6"],
    "index": ["index_stats_w2", "index_stats_w3", "index_stats_w5", "index_rows_w4"],
    "time": ["time_grid_w2", "time_grid_w3", "time_grid_w4", "time_grid_w6", "spark_cost_w6"],
}


def main(sf_dir: str, groups: list[str]) -> None:
    from pyspark.sql import SparkSession

    from coverspark import registry, registry_study

    known = registry.QUERIES | registry_study.QUERIES
    spark = SparkSession.builder.master("local[*]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for g in groups or GROUPS:
        for name in GROUPS[g]:
            for one in sf_dir.split(","):
                print(f"\n{g}: {name} on {one}")
                known[name](spark, one).show(60, truncate=60)


if __name__ == "__main__":
    main(sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.01", sys.argv[2:])
