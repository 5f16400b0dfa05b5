"""operators of hopwise."""
