"""Column functions, SQL surface and table functions."""
