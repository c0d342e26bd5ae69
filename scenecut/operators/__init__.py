"""Operators over frames, shots, edges, segments, scenes and truth."""
