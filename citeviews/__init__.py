"""Citations for query results, as Spark plans."""
