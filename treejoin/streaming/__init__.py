"""Containment over streams: static ancestors, windows as calendar nodes, children appended with state."""
