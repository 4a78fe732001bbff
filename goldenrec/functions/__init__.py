"""Column functions: the rule function library, nested paths and units."""
