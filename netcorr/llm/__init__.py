"""Operators for preparing training text and vectors; nothing outside imports this subpackage."""
