"""Spark-native approximate-duplicate detection and elimination for record collections."""

__all__ = ["__version__"]
__version__ = "0.1.0"
