"""Portable hashing, bit vectors and the plan-label parser."""
