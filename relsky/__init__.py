"""Threshold queries on relative skylines of uncertain objects, as Spark plans."""
