"""Traces from tables and files."""
