"""The experiments, re-expressed on the given tables, and the chain from relation to ranked answer that they share."""
