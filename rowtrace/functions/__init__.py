"""Column-level helpers: attribute mappings and null-safe matching."""
