"""Corpus operators for training-data pipelines (quality, dedup, packing, archives ...)."""
