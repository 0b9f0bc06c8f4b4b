"""Degree analytics on multigraph edge streams, as Spark plans."""
