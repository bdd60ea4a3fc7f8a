"""Identification on streams, and uncertain vectors measured from streams."""
