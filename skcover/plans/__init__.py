"""Choice of physical strategies, and shared tables between stages."""
