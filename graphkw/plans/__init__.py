"""Graphs and indexes as plans over tables."""
