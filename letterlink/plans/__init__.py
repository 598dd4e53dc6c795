"""The experiments over the given tables: Spark plans, and SQL that says the same another way."""
