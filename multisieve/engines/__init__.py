"""Baseline matchers with the sieve's scan interface: scan(buf, offs) -> row, start, entry."""
