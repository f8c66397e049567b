"""Baskets and supports from streams."""
