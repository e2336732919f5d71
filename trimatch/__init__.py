"""trimatch: similarity search under true metrics, with triangle-inequality bounds, on Spark."""

__version__ = "0.1.0"
