"""The sampling loops, and the oracle texts that recompute them in SQL."""
