"""rangesieve: near-duplicate removal and bounded-set clustering on Spark."""

__version__ = "0.1.0"
