"""The function catalogue, and functions for Python and SQL users."""
