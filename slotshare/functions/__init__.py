"""Column functions and algebra."""
