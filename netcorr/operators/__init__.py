"""Logical operators: graphs, events, proximities, null models, scores, synthetic events."""
