"""votemine: sampled pattern mining for Spark, with exact baselines and measures."""
