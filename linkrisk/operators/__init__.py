"""Graphs, scores, trust, features, labels, seeds and learners."""
