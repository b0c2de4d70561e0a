"""Triangles over streams of edges."""
