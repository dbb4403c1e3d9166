"""Batch samplers: many samples of one table prepared together, each a slice (sid, pos, eid)."""
