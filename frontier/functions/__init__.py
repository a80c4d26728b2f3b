"""Preferences, distances, dominance and the NumPy kernels behind the operators."""
