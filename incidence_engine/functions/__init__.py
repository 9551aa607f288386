"""Functions that built-in expressions do not cover."""
