"""Miners, baselines and surrounding relational operators."""
