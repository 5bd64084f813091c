"""Keyword search over the results of parameterized query forms, as Spark plans."""
