"""Operators on baskets, lattices and rules; all take and return DataFrames."""
