"""Operators for preparing training text; nothing else in blockloom imports this subpackage."""
