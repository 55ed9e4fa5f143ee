"""Where assertions come from, and where results go."""
