"""Connected components of very large graphs on Spark, and the operators around them."""
