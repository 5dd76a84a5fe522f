"""The three reference queries: grouped total, top-k by frequency, nested join."""
