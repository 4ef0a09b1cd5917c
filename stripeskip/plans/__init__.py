"""Pruned queries."""
