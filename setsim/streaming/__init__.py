"""Set-similarity joins over streams."""
