"""closurelake: transitive closure of very large arc relations on Spark, with the operators around it."""
