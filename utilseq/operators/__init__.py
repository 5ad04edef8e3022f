"""Operators over utility cells: build, bound, mine, complete."""
