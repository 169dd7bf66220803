"""Condensed facts over streams. Counters add up, so they can be kept by window."""
