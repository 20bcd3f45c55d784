"""Tables, baskets, and written intermediate results."""
