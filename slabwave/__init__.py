"""slabwave: an out-of-core wave simulation engine with lossy codes, for Spark."""
