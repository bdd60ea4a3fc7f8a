"""The parameter tree: pages of objects with close means and close spreads, and searches that skip pages."""
