"""Part of switchscan."""
