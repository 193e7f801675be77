"""Column expressions over ticks and intervals."""
