"""Sampling, estimators, baselines and the relational operators around them."""
