"""gridsieve: compact, never-miss range filters on numeric keys for Spark."""
