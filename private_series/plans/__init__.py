"""Plan hygiene: written intermediate tables."""
