"""Part of slabwave."""
