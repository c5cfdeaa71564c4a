"""Structured Streaming around the methods: arriving queries, growing indexes, query-log windows."""
