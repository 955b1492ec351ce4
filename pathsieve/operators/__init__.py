"""Paths, chains, diagonals, products, pruners, verifiers, measures."""
