"""Operators that prepare text, pages and vectors for training at scale."""
