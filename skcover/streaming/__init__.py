"""Windows and standing queries over a stream of objects."""
