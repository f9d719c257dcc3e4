"""Boosted trees over very wide, sparse data, and the operators around them."""
