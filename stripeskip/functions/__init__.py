"""Key and bit functions."""
