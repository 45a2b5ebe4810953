"""Column helpers and the small UDF surface."""
