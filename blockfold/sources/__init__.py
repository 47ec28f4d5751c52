"""Graphs: the model, readers and writers, and the views over the given tables."""
