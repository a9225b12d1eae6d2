"""Round loops and distributed ranks that several operators share."""
