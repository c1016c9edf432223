"""Operators of a large-scale training-text pipeline; nothing outside imports this subpackage."""
