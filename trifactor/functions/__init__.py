"""Part of trifactor."""
