"""Small graphs whose numbers are known by hand."""

from graphkw.evaluation.examples import graph, publication_candidates, publications

__all__ = ["graph", "publication_candidates", "publications"]
