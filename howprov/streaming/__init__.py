"""Provenance over streams."""
