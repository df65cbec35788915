"""delaywatch: monitoring how the parts of a machine act on each other over time, on Spark."""
