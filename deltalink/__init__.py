"""Incremental record linkage on Spark: blocking, similarity graphs and graph clustering kept up to date."""
