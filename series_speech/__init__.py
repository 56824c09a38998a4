"""Time series turned into short spoken descriptions, written for Spark."""
