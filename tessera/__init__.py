"""Coded three-dimensional block matrix multiplication as DataFrame plans."""
