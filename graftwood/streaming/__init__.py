"""Forests and windows over streams of edges and events."""
