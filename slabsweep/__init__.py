"""Interval, segment and corpus operators written as Spark plans."""
