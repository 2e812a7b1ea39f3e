"""Part of the gap clustering engine."""
