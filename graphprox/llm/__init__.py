"""Operators for preparing training text at scale; nothing else in graphprox imports them."""
