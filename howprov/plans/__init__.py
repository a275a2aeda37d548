"""Queries as trees: algebra, parser, rewritings, optimisation."""
