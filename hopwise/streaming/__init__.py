"""streaming of hopwise."""
