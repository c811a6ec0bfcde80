"""Variance of table columns from block samples, with guarantees."""
