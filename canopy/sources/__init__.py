"""Where trees come from, and where results go."""
