"""switchscan: switch-event detection over aggregate electricity samples, on Spark."""

__version__ = "0.1.0"
