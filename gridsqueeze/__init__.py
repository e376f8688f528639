"""Error-bounded compression of gridded fields on Spark, and the analytics around it."""

__version__ = "0.1.0"
