"""Whole runs: the two-pass miner and its SQL form."""
