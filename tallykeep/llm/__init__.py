"""Operators for preparing training text. Nothing else in tallykeep imports this package."""
