"""Cascaded block compression for Spark: encodings, selection by sampling, block store, measures."""
