"""Road-map repair from vehicle traces, written for Spark."""
