"""Edges that arrive in order of their start: labels and condensation kept up to date batch by batch."""
