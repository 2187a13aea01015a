"""Operators for preparing training text and pages; nothing outside this folder imports them."""
