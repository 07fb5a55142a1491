"""Ranked answers to conjunctive queries from few stored orders."""
