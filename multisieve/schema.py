"""Schemas of the engine's relations."""

PATTERNS = "pid long, pat binary, nocase boolean, grp string"
MATCHES = "pid long, start long, len int"
SEGMENTS = "seg_no int, base long, own int, body binary"
PHASES = (
    "windows long, pass_init long, pass_tier long, pass_tail long, verify long, hits long, matches long"
)
