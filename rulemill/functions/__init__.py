"""Column functions and table functions that mining needs."""
