"""Joins and the operators around them."""
