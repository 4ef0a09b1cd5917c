"""Streams of immutable segments."""
