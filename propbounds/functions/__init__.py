"""Functions for user queries."""
