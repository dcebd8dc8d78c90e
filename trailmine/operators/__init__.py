"""Operators of place-set mining: locality, evidence, supports, lattice, indexes, miners, baselines and measures."""
