"""One-pass summaries on Spark: histograms, K-center and K-median by climbing ladders."""
