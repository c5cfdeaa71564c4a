"""Workloads, accuracy and cost."""
