"""Votes from observed choices, as they arrive."""
