"""Pattern matching on graph views and accumulator aggregation, on Spark."""
