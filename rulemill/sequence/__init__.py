"""Sequential patterns with time constraints."""
