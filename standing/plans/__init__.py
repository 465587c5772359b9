"""Placing queries in groups, cost models, statistics, and the choice of strategies."""
