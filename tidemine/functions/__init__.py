"""Building blocks: exact thresholds, lattice kernels, itemset functions, storage."""
