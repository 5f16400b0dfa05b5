"""functions of hopwise."""
