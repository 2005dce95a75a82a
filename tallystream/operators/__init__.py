"""Miners of frequent items and itemsets, exact answers, measures and the operators around them."""
