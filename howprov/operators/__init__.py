"""Evaluation: plain, annotated, provenance tables and their decoding, aggregates, baselines, relational operators."""
