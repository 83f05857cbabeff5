"""Containment joins: the proposed family, the region-coded baselines, and the parts they share."""
