"""Baskets and supports on streams."""
