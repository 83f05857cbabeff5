"""Trees from tables, pages and texts, and ways to write coded nodes."""
