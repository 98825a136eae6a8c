"""Auctions on streams."""
