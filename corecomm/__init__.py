"""Core-community analytics on Spark: methods, baselines and measures as DataFrame plans."""
