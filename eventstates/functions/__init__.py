"""Costs in bits, as numbers and as columns."""
