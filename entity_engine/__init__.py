"""Entity resolution for Spark: hash-blocked records, two places to compare them, one answer."""

__version__ = "0.1.0"
