"""Independent random draws from range queries, as Spark DataFrame plans."""

__version__ = "0.1.0"
