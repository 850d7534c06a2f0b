"""Compositions of operators: fixtures, audits, experiments."""
