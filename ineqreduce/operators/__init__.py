"""Frontiers, semi-joins, generalized semi-joins and the programs built of them."""
