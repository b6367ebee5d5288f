"""Strategy choice and experiment plans."""
