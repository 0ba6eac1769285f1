"""Matching of one document (or segment) with cursors and stacks: plain Python, no Spark."""
