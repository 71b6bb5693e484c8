"""Layouts, builders, traversal steps and algorithms."""
