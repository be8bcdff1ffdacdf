"""Entity resolution over dirty listings, written as Spark plans."""
