"""Expected-support pattern mining over uncertain transactions, on Spark."""

__version__ = "0.1.0"
