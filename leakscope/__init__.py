"""Leakscope: how far hidden attribute values can be inferred from public ones, on Spark."""
