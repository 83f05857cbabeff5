"""Operators around the joins: encoding, roll-ups, paths, nearest ancestors, measures."""
