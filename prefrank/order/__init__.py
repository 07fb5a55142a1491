"""Orders of a class's signatures that agree with its effective preferences."""
