"""Quorum detection over distributed item sets, expressed as Spark plans."""

__version__ = "0.1.0"
