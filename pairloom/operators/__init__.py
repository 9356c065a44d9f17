"""Nearest pairs, trees, layers, baselines and the relational operators around them."""
