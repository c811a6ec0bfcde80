"""Closed forms, hashing and scaling."""
