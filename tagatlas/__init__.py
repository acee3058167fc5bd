"""Event clustering over space and time on Spark."""
