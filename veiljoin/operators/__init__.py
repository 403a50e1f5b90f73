"""Filters, linkage, entropy, attacks, baselines and disclosure."""
