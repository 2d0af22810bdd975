"""Column builders, coordinate functions and range spaces."""
