"""quietcount: one-time differentially private publication of column counts on Spark."""

__version__ = "0.1.0"
