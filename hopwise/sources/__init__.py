"""sources of hopwise."""
