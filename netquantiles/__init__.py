"""Approximate quantiles over data spread on many nodes: thin samples that carry their local ranks."""
