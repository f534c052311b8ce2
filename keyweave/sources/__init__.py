"""Where relations come from and where results go."""
