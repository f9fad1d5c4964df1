"""Queries: methods, workloads and relational operators, each with its SQL."""
