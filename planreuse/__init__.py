"""Workload-wide computation reuse on Spark: which plan fragments to store, and which job reads which."""
