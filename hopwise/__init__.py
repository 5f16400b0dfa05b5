"""hopwise: batch enumeration of hop-bounded simple paths on Spark."""

__version__ = "0.1.0"
