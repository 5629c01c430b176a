"""Column functions that turn values into sets, and their SQL names."""
