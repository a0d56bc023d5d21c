"""Column, SQL, aggregate and table functions."""
