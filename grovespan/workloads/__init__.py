"""Registered queries, their SQL on base tables, and the experiments."""
