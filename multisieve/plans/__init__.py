"""Pattern plans: bitmaps, tiers, verify tables and the compiled sieve."""
