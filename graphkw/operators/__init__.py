"""Candidates, rewriters, searches and the relational operators around them."""
