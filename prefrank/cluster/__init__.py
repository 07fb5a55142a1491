"""Few orders that stand for many."""
