"""Keyword-query rewriting over data graphs, as DataFrame plans."""
