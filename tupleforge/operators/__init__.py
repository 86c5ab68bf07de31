"""Engines that evaluate the algebra, and baselines."""
