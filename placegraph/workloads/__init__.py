"""Registered queries and the experiments."""
