"""Operators for preparing training text, each named after what it does; nothing else in the library imports them."""
