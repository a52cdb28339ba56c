"""Three-factor outcome analytics on Spark."""
