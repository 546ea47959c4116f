"""Object sets, query sets, and where they are read from and written to."""
