"""Column functions on tree codes, and their SQL forms."""
