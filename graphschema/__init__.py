"""Schema discovery for property graphs on Spark."""
