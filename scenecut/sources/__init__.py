"""Reels, readers and writers."""
