"""Moments kept up under updates, and windows over event streams."""
