"""Corpus operators for training-data pipelines; nothing outside this folder imports it."""
