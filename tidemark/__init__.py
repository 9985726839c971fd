"""A private, growing, queryable store on Spark, and the operators around it."""
