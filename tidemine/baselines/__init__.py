"""Miners to compare with: level-wise, interleaved block counting, brute force, Spark's own, sampling, rescans."""
