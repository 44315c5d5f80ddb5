"""Registered queries of the graph engine and their SQL."""
