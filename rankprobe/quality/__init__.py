"""Measures of results and of cost, and what the predictions promise."""
