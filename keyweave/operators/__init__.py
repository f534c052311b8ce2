"""Statistics, evaluators and measures."""
