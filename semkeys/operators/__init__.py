"""Join, closure and relational operators."""
