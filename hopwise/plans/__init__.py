"""plans of hopwise."""
